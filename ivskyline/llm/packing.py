"""Best-fit packing of tokenised documents under several capacities at once.

A piece of length l needs the vector (l tokens, 1 document, l*l attention cost). All three follow from l, so the
whole corpus is described by a histogram over at most `capacity` lengths. The driver packs that histogram, whole runs
of equal pieces at a time, and each piece then finds its place from its rank among the pieces of its length. What the
driver holds is bounded by the capacity, never by the corpus; ranks are taken within salted groups, so a length that
most pieces share is dealt over many tasks.

Null and empty texts are documents of one token, the end token. Rows that repeat are packed as often as they occur.
A null id is kept. Very long documents are cut into pieces like all others. An empty table gives an empty result.
"""

from __future__ import annotations

import base64
import functools
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import partitions, table, written

TOKENIZER = "byte_bpe_50k.json"
RANKS = "byte_bpe_50k.tiktoken"
END = 2
GROUP = 256


def tokenizer_path(name: str = TOKENIZER) -> str:
    from ivskyline import _tokenizer_assets

    return _tokenizer_assets.path(name)


@functools.cache
def encoder(path: str | None = None, ranks: str | None = None):
    """text -> ids as the tokenizer file has them, without special tokens.

    With `ranks`, the same vocabulary read as byte ranks gives the same ids some five times faster;
    texts that spell out a special token go to the tokenizer itself.
    """
    from tokenizers import Tokenizer

    slow = Tokenizer.from_file(path or tokenizer_path())
    if ranks is None:
        return lambda text: np.array(slow.encode(text, add_special_tokens=False).ids, dtype="<u4")
    from ivskyline import _tokenizer_assets
    import tiktoken

    with open(ranks, "rb") as f:
        merges = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    fast = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=merges, special_tokens={})
    special = [str(t) for t in slow.get_added_tokens_decoder().values()]

    def encode(text: str) -> np.ndarray:
        if any(s in text for s in special):
            return np.array(slow.encode(text, add_special_tokens=False).ids, dtype="<u4")
        return np.array(fast.encode_ordinary(text), dtype="<u4")

    return encode


def cut(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n tokens: whole pieces, the remainder first."""
    first = n % capacity or min(n, capacity)
    return [(0, first), *((s, capacity) for s in range(first, n, capacity))]


def pieces(docs: DataFrame, doc: str = "doc_id", text: str = "text", capacity: int = 1024, end: int = END, path: str | None = None, ranks: str | None = None, ids: bool = True) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32[, ids]) for each piece of each document's ids and the end token."""
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids array<int>" * ids
    arrow = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()] + [pa.list_(pa.int32())] * ids
    names = ["doc_id", "piece", "start", "length", "ids_crc32"] + ["ids"] * ids

    def run(batches):
        encode = encoder(path, ranks)
        rows: list[tuple] = []
        size = 0
        for batch in batches:
            for key, value in zip(batch.column(0), batch.column(1), strict=True):
                got = np.append(encode(value.as_py() or ""), np.array([end], dtype="<u4"))
                for k, (start, length) in enumerate(cut(len(got), capacity)):
                    part = got[start : start + length]
                    rows.append((key.as_py(), k, start, length, zlib.crc32(part.astype("<u4").tobytes())) + ((part.astype(np.int32),) if ids else ()))
                size += len(got)
                if size > 1 << 20:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), arrow, strict=True)], names)
                    rows, size = [], 0
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), arrow, strict=True)], names)

    return docs.select(F.col(doc).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, schema)


@dataclass
class Plan:
    """Runs of equal pieces: those of `length` with ranks in [low, high) stand at `offset` in sequences from `first` on."""

    length: np.ndarray
    low: np.ndarray
    first: np.ndarray
    offset: np.ndarray
    sequences: int

    def place(self, length: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        # runs are in order of (length, low)
        at = np.empty(len(length), dtype=np.int64)
        for l in np.unique(length):
            own = np.flatnonzero(length == l)
            a, b = np.searchsorted(self.length, [l, l + 1])
            at[own] = a + np.searchsorted(self.low[a:b], rank[own], side="right") - 1
        return self.first[at] + rank - self.low[at], self.offset[at]


def plan_histogram(counts: dict[int, int], capacity: int = 1024, documents: int | None = None, attention: int | None = None, weights=(1.0, 1.0, 1.0), score: str = "norm") -> Plan:
    """Best fit, longest first, over whole runs of equal pieces.

    A bin's residual is the vector of tokens, documents and attention cost it still takes, each as a share of
    its capacity. Among the bins that take a piece under every capacity, score "norm" picks that with the least weighted
    norm of what would be left; "dot" that with the largest weighted dot product of need and residual.
    """
    full = np.array([capacity, documents or capacity, attention or capacity * capacity], dtype=np.int64)
    w = np.asarray(weights, dtype=float)
    left = np.empty((0, 3), dtype=np.int64)  # residual of each group of equal bins
    first, count = np.empty(0, dtype=np.int64), np.empty(0, dtype=np.int64)
    runs: list[tuple[int, int, int, int]] = []
    n_bins = 0
    for l in sorted(counts, reverse=True):
        need = np.array([l, 1, l * l], dtype=np.int64)
        if (need > full).any():
            raise ValueError(f"a piece of {l} tokens does not fit an empty sequence")
        todo, rank = counts[l], 0
        while todo:
            fits = np.flatnonzero((left >= need).all(axis=1)) if len(left) else np.empty(0, dtype=int)
            if len(fits):
                rest = (left[fits] - need) / full
                value = (w * rest * rest).sum(axis=1) if score == "norm" else -(w * (need / full) * (left[fits] / full)).sum(axis=1)
                g = fits[np.argmin(value)]
                residual, base, have = left[g], first[g], count[g]
            else:
                g, residual, base, have = -1, full, n_bins, todo
            each = int((residual // need).min())
            used = min(int(have), -(-todo // each)) if g >= 0 else -(-todo // each)
            whole = min(used, todo // each)
            new = []
            at = int(capacity - residual[0])
            if whole:
                for j in range(each):
                    runs.append((l, rank, int(base), at + j * l))
                    rank += whole
                new.append((residual - each * need, base, whole))
            if used > whole:  # the last bin takes what is left over
                extra = todo - whole * each
                for j in range(extra):
                    runs.append((l, rank, int(base) + whole, at + j * l))
                    rank += 1
                new.append((residual - extra * need, base + whole, 1))
            todo = counts[l] - rank
            if g >= 0:
                if have > used:
                    new.append((residual, base + used, have - used))
                keep = np.arange(len(left)) != g
                left, first, count = left[keep], first[keep], count[keep]
            else:
                n_bins += used
            new = [x for x in new if (x[0] > 0).all()]
            if new:
                left = np.vstack([left, *[x[0][None] for x in new]])
                first, count = np.append(first, [x[1] for x in new]), np.append(count, [x[2] for x in new])
    table_ = np.array(sorted(runs), dtype=np.int64).reshape(-1, 4)
    return Plan(table_[:, 0], table_[:, 1], table_[:, 2], table_[:, 3], n_bins)


def pack(items: DataFrame, capacity: int = 1024, documents: int | None = None, attention: int | None = None, weights=(1.0, 1.0, 1.0), score: str = "norm", order=("doc_id", "piece")) -> DataFrame:
    """items with sequence_id and offset. `items` has a column length; it is read twice, so it should be a written table."""
    spark = items.sparkSession
    counts = {r.length: r.n for r in items.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most `capacity` rows
    plan = plan_histogram(counts, capacity, documents, attention, weights, score)
    # ranks are taken in groups of some hundred pieces, or of a share of a length that very many have
    most = 4 * partitions(spark, 8)
    salts = F.broadcast(spark.createDataFrame([(k, min(most, -(-n // GROUP))) for k, n in counts.items()], "length long, _salts int"))
    salted = items.join(salts, "length").withColumn("_salt", F.pmod(F.xxhash64(*order), F.col("_salts")).cast("int"))
    groups = salted.groupBy("length", "_salt").agg(F.count("*").alias("n"))
    before = groups.select("length", "_salt", (F.sum("n").over(Window.partitionBy("length").orderBy("_salt")) - F.col("n")).alias("_before"))
    ranked = salted.join(before, ["length", "_salt"]).withColumn("_rank", F.col("_before") + F.row_number().over(Window.partitionBy("length", "_salt").orderBy(*order)) - 1)
    shared = spark.sparkContext.broadcast(plan)
    names = items.columns
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in items.schema) + ", sequence_id long, offset long"

    def run(batches):
        for batch in batches:
            t = pa.table(batch)
            sequence, offset = shared.value.place(t["length"].to_numpy(), t["_rank"].to_numpy())
            yield from t.select(names).append_column("sequence_id", pa.array(sequence, pa.int64())).append_column("offset", pa.array(offset, pa.int64())).to_batches()

    return ranked.select(*names, "_rank").mapInArrow(run, schema)


def op10_pack(spark, sf_dir: str) -> DataFrame:
    items = written(pieces(table(spark, sf_dir, "documents"), ranks=tokenizer_path(RANKS), ids=False), "pieces")
    return pack(items)


QUERIES = {"op10_best_fit_packing": op10_pack}
ORACLES: dict[str, str] = {}
