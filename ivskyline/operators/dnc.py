"""Skylines of a path of nested intervals [k:hi] at once: the left end at which each series first enters, going back in time from hi."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import kernels
from ..store import written
from .assemble import cut
from .merge import matrix

GROUP = 20_000  # series that one task treats together; more are treated in blocks by the same kernel
MEET = 8192  # series to a block where pairs of blocks meet: their number is squared, so blocks are never smaller than this
WORD = 62  # flags in a long


def paths(packed: DataFrame, lo: int, his: list[int]) -> DataFrame:
    """(hi, series_id, vals over [lo:hi]) for each right end."""
    own = cut(packed, lo, max(his))
    ends = F.array(*[F.lit(h).cast("long") for h in sorted(set(his))])
    return own.select("series_id", "vals", F.explode(ends).alias("hi")).select("hi", "series_id", F.slice("vals", 1, (F.col("hi") - lo + 1).cast("int")).alias("vals"))


KERNELS = {
    "reduced": kernels.reduced_path,
    "shared": kernels.shared_path,
    "pairwise": lambda v: kernels.first_levels(kernels.unblocked(v, v)),
    "separate": kernels.levels_one_by_one,
}


def path_levels(packed: DataFrame, lo: int, his: list[int], kernel: str = "reduced", group: int = GROUP, n: int | None = None) -> DataFrame:
    """(hi, k, series_id): k is the greatest left end in [lo:hi] with the series in the skyline of [k:hi]; series that enter nowhere have no row.

    kernel: shared divide and conquer, over all series or reduced to those that can be in any of the skylines; pairwise blocking, or a divide and conquer for each interval by itself. Each right end is a path of its
    own, so they run side by side. Sets beyond `group` series are dealt into blocks: the kernel finds each block's skylist, and the skylists are merged.
    """
    n = packed.count() if n is None else n
    return path_levels_distributed(packed, lo, his, -(-n // group), kernel, group) if n > group else _levelled(paths(packed, lo, his), lo, kernel)


def distinct(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(distinct rows, the place of each row among them): equal series are blocked alike, so they are compared once. Decimals are left as they are."""
    if values.dtype.kind == "O" or not len(values):
        return values, np.arange(len(values))
    rows, back = np.unique(values, axis=0, return_inverse=True)
    return rows, back.reshape(-1)


def _levelled(rows: DataFrame, lo: int, kernel: str) -> DataFrame:
    """Levels of the rows (hi, series_id, vals), a task to each right end."""
    run = KERNELS[kernel]

    def one(t: pa.Table) -> pa.Table:
        level = run(matrix(t["vals"]))
        keep = np.flatnonzero(level >= 0)
        return pa.table({"hi": t["hi"].take(pa.array(keep)), "k": pa.array(level[keep] + lo, pa.int64()), "series_id": t["series_id"].take(pa.array(keep))})

    kind = rows.schema["series_id"].dataType.simpleString()
    return rows.groupBy("hi").applyInArrow(one, f"hi long, k long, series_id {kind}")


def path_levels_distributed(packed: DataFrame, lo: int, his: list[int], blocks: int, kernel: str = "shared", group: int = GROUP, meet: int = MEET) -> DataFrame:
    """The same over blocks of series. What dominates a series on [k:hi], or something that dominates it in turn, is in its block's skyline there; so only series that the kernel finds in
    some element of their block's skylist can have a level, and only they need be looked at as dominators. While those of a path fit one task the kernel treats them
    together. Beyond that they are dealt anew, into blocks of `group` series or of `meet` if that is more; each pair of blocks gives one flag for each k, and all flags must hold.
    """
    rows = paths(packed, lo, his)
    width = max(his) - lo + 1
    words = -(-width // WORD)
    kind = rows.schema["series_id"].dataType.simpleString()
    vals = rows.schema["vals"].dataType.simpleString()
    names = [f"f{k}" for k in range(words)]
    flag_types = ", ".join(f"{f} long" for f in names)
    run = KERNELS[kernel]

    def own(t: pa.Table) -> pa.Table:
        return t.take(pa.array(np.flatnonzero(run(matrix(t["vals"])) >= 0)))

    dealt = rows.withColumn("b", F.pmod(F.xxhash64("series_id"), F.lit(blocks)).cast("int"))
    local = written(dealt.groupBy("hi", "b").applyInArrow(own, f"hi long, series_id {kind}, vals {vals}, b int"), "skylists")
    most = local.groupBy("hi").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
    if most <= group:
        return _levelled(local.drop("b"), lo, kernel)

    def as_words(free: np.ndarray) -> list[pa.Array]:
        wide = np.zeros((len(free), words * WORD), dtype=bool)
        wide[:, : free.shape[1]] = free
        weights = np.int64(1) << np.arange(WORD, dtype=np.int64)
        return [pa.array((wide[:, k * WORD : (k + 1) * WORD] * weights).sum(axis=1), pa.int64()) for k in range(words)]

    # how many meet is known by now: pairs of the blocks from before would be as many as the square of their number, however few series each has
    blocks = -(-most // max(group, meet))
    every = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    local = local.withColumn("b", F.pmod(F.xxhash64("series_id", F.lit(1)), F.lit(blocks)).cast("int"))
    targets = local.select("hi", F.col("b").alias("tb"), "series_id", "vals", every.alias("sb"))
    sources = local.select("hi", F.col("b").alias("sb"), "vals", every.alias("tb"))

    def cross(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows:
            return pa.table({"hi": pa.array([], pa.int64()), "series_id": left["series_id"], **{f: pa.array([], pa.int64()) for f in names}})
        (v, back), rivals = distinct(matrix(left["vals"])), distinct(matrix(right["vals"]))[0]
        free = (kernels.unblocked(v, rivals) if len(rivals) else np.ones(v.shape, dtype=bool))[back]
        return pa.table({"hi": left["hi"], "series_id": left["series_id"], **dict(zip(names, as_words(free), strict=True))})

    met = targets.groupBy("hi", "tb", "sb").cogroup(sources.groupBy("hi", "tb", "sb")).applyInArrow(cross, f"hi long, series_id {kind}, {flag_types}")
    joined = met.groupBy("hi", "series_id").agg(*[F.bit_and(f).alias(f) for f in names])
    top = F.lit(None).cast("long")
    for k, f in enumerate(names):
        top = F.when(F.col(f) != 0, F.lit(k * WORD) + F.length(F.bin(f)) - 1).otherwise(top)
    return joined.select("hi", (top + lo).alias("k"), "series_id").where("k is not null")


def skylist(packed: DataFrame, lo: int, hi: int, kernel: str = "reduced") -> DataFrame:
    """(hi, level, series_id): element `level` holds the series in the skyline of [hi-level:hi] and of no shorter interval of the path."""
    return path_levels(packed, lo, [hi], kernel).select("hi", (F.col("hi") - F.col("k")).alias("level"), "series_id")


def divide_conquer_skyline(packed: DataFrame, i: int, j: int) -> DataFrame:
    """(series_id) of the skyline on [i:j] by divide and conquer inside each partition, merged."""
    from .merge import global_skyline

    own = cut(packed, i, j).select("series_id", "vals")

    def run(batches):
        parts = [pa.Table.from_batches([b]) for b in batches if b.num_rows]
        if parts:
            t = pa.concat_tables(parts)
            yield from t.take(pa.array(kernels.divide_conquer(matrix(t["vals"])))).to_batches()

    return global_skyline(own.mapInArrow(run, own.schema))
