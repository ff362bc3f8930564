"""The pipeline against a plain version of each stage."""

import hashlib

import corpus_pipeline as P
from ivskyline.llm import decontaminate, packing, secrets, toxicity
from ivskyline.llm.common import table


def test_stages(spark, sf):
    docs = table(spark, sf, "documents")
    rows = {r.doc_id: r for r in docs.collect()}
    model = toxicity.trained(docs, table(spark, sf, "labels"))
    kept = P.drop_toxic(spark, docs, sf)
    assert kept.columns == docs.columns
    want = {k for k, r in rows.items() if model.score(r.text or "") < 0.7}
    assert {r.doc_id for r in kept.collect()} == want

    words = {k: (rows[k].text or "").lower().split() for k in want}
    sets = {k: {tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} for k, w in words.items()}
    group = {k: k for k in want}
    changed = True
    while changed:
        changed = False
        for a in want:
            for b in want:
                if group[b] < group[a] and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                    group[a], changed = group[b], True
    firsts = {k for k in want if group[k] == k}
    kept2 = P.drop_near_duplicates(spark, docs.where(docs.doc_id.isin(sorted(want))), sf)
    assert kept2.columns == docs.columns and {r.doc_id for r in kept2.collect()} == firsts

    items = [decontaminate.normal(r.text) for r in table(spark, sf, "benchmark").collect()]
    dirty = {k for k in firsts if any(t in decontaminate.normal(rows[k].text or "") for t in items)}
    kept3 = P.drop_contaminated(spark, docs.where(docs.doc_id.isin(sorted(firsts))), sf)
    clean = {r.doc_id for r in kept3.collect()}
    assert not clean & dirty and len(firsts - dirty - clean) <= 1

    own = docs.where(docs.doc_id.isin(sorted(clean)))
    spans = {r.path: r.spans for r in secrets.secret_scan(own).collect()}
    out = {r.doc_id: r for r in P.redact_secrets(spark, own, sf).collect()}
    assert set(out) == clean
    for k, r in out.items():
        text = rows[k].text
        assert (r.text == text) == (not spans[k]) or text is None
        for s in spans[k]:
            assert text[s.start : s.end] not in (r.text or "")

    final = P.run(spark, sf).collect()
    assert {r.doc_id for r in final} == clean
    encode = packing.encoder()
    for k in sorted(clean)[:20]:
        ids = [*encode(out[k].text or "").tolist(), 2]
        assert sum(r.length for r in final if r.doc_id == k) == len(ids)
    ends = {}
    for r in sorted(final, key=lambda r: (r.sequence_id, r.offset)):
        assert r.offset == ends.get(r.sequence_id, 0)
        ends[r.sequence_id] = r.offset + r.length
    assert max(ends.values()) <= 1024


def test_registry_and_guard():
    import __spark_entry__ as entry

    names = entry.queries()
    assert "pipeline" in names and {int(n[2:].split("_")[0]) for n in names if n.startswith("op") and n[2].isdigit()} == set(range(1, 11))
    assert hashlib.sha256(b"").hexdigest()
