"""What the experiments read off: shares, space, times, and the counters behind them."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import maxsketch
from ..operators import otf, slide, views


def skyline_share(packed: DataFrame, sky: DataFrame) -> DataFrame:
    """(n, members, per_mille)"""
    counts = packed.agg(F.count("*").alias("n"))
    members = sky.agg(F.count("*").alias("members"))
    return counts.select("n", members.scalar().alias("members")).select("n", "members", F.floor(F.col("members") * 1000 / F.col("n")).alias("per_mille"))


def view_space(nrsky: DataFrame, n: int, w: int) -> DataFrame:
    """(rows, per_mille): ids stored in the view against the n*w raw values, both of eight bytes; an interval is named once, as a directory is."""
    return nrsky.agg(F.count("*").alias("rows")).select("rows", F.floor(F.col("rows") * 1000 / F.lit(n * w)).alias("per_mille"))


def fly_space(packed: DataFrame, w: int) -> DataFrame:
    """(tree, sketch, per_mille): a tree node and a sketch pair hold a value and a place, so they count double."""
    size = F.size(maxsketch.of_packed(F.col("vals"), F.col("lo")))
    kept = packed.agg((F.count("*") * w).alias("tree"), F.sum(size).alias("sketch"), F.count("*").alias("n"))
    return kept.select("tree", "sketch", F.floor((F.col("tree") + F.col("sketch")) * 2 * 1000 / (F.col("n") * w)).alias("per_mille"))


def sketch_lengths(packed: DataFrame) -> DataFrame:
    size = F.size(maxsketch.of_packed(F.col("vals"), F.col("lo")))
    return packed.agg(F.min(size).alias("least"), F.max(size).alias("most"), F.sum(size).alias("total"), F.count("*").alias("n"))


def first_step_pruning(packed: DataFrame, members: DataFrame, w_lo: int, t_new: int) -> DataFrame:
    """(pairs, kept): pairs of an old member and another series, and those that the first step's rule leaves to be compared."""
    n = packed.agg(F.count("*").alias("n"))
    m = members.agg(F.count("*").alias("m"))
    kept = slide.surviving_pairs(packed, members, w_lo, t_new).agg(F.count("*").alias("kept"))
    return n.select((m.scalar() * (F.col("n") - 1)).alias("pairs"), kept.scalar().alias("kept"))


def inversions(before: DataFrame, after: DataFrame) -> DataFrame:
    """(moved): series whose place in the order may change in a slide."""
    from ..operators.orderlist import moved

    return moved(before, after).agg(F.count("*").alias("moved"))


def false_positives(nrsky: DataFrame, packed: DataFrame, i: int, j: int) -> DataFrame:
    """(candidates, members): what the stored rows offer and what is left after the tie checks."""
    offered = views.candidates(nrsky, i, j).select("series_id").distinct().agg(F.count("*").alias("candidates"))
    kept = views.query(nrsky, packed, i, j).agg(F.count("*").alias("members"))
    return offered.select("candidates", kept.scalar().alias("members"))


def scan_counters(packed: DataFrame, i: int, j: int, bound: str = "window") -> DataFrame:
    """(examined, removed, kept) summed over partitions."""
    return otf.scanned(otf.candidates(packed, i, j, bound), counted=True).agg(F.sum("examined").alias("examined"), F.sum("removed").alias("removed"), F.sum("kept").alias("kept"))


def tree_visits(packed: DataFrame, i: int, j: int, w: int, t_c: int) -> DataFrame:
    """(height, least, most, total): nodes that the range minima of [i:j] visit in the trees."""
    import numpy as np
    import pyarrow as pa

    from ..functions import rpst

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                xs, ys = rpst._matrices(batch.column(0))
                seen = np.zeros(len(xs), dtype=np.int64)
                for a, b in rpst.circular(i, j, w):
                    rpst.range_min(xs, ys, a, b, w, seen)
                yield pa.RecordBatch.from_arrays([pa.array(seen)], ["visited"])

    seen = rpst.trees(packed, t_c, w).select("tree").mapInArrow(run, "visited long")
    return seen.agg(F.lit(rpst.height(w)).alias("height"), F.min("visited").alias("least"), F.max("visited").alias("most"), F.sum("visited").alias("total"))


def tie_recoveries(packed: DataFrame, sky: DataFrame, lo: int, t: int, mode: str = "tie_dominated") -> DataFrame:
    """(series, members, entering): how far the second step cuts its input, and how many it takes in beside the skyline."""
    own = packed.agg(F.count("*").alias("series"))
    members = sky.agg(F.count("*").alias("members"))
    entering = slide.path_candidates(packed, sky, lo, t, mode).agg(F.count("*").alias("entering"))
    return own.select("series", members.scalar().alias("members"), entering.scalar().alias("entering"))


def timed(action, runs: int = 3) -> float:
    """Mean seconds of an action, after one run that does not count."""
    action()
    t = time.perf_counter()
    for _ in range(runs):
        action()
    return (time.perf_counter() - t) / runs
