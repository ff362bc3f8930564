"""All queries and SQL of the subpackage."""

from . import decontaminate, html, media, packing, quality, secrets, simhash, substrings, toxicity, warc

_MODULES = (decontaminate, html, media, packing, quality, secrets, simhash, substrings, toxicity, warc)
QUERIES = {k: v for m in _MODULES for k, v in m.QUERIES.items()}
ORACLES = {k: v for m in _MODULES for k, v in m.ORACLES.items()}
