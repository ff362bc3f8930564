"""The materialised view: each series only at its minimal skyline intervals.

An interval is minimal for a series if the series is in its skyline and in that of no smaller interval inside. A series has at most one
minimal interval for each left end and each right end, so the view has at most w rows a series. A query gathers the rows of all intervals it contains; what it must
still drop are series that some other one ties on a minimal interval and beats on the rest of the query.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import kernels
from .assemble import cut
from .dnc import path_levels
from .merge import matrix


def drop_redundant(levels: DataFrame) -> DataFrame:
    """(lo, hi, series_id) of the path levels (hi, k, series_id) whose left end lies beyond that of every earlier minimal interval of the series."""
    earlier = Window.partitionBy("series_id").orderBy("hi").rowsBetween(Window.unboundedPreceding, -1)
    newest = F.max("k").over(earlier)
    return levels.withColumn("_newest", newest).where(F.col("_newest").isNull() | (F.col("k") > F.col("_newest"))).select(F.col("k").alias("lo"), "hi", "series_id")


def build(packed: DataFrame, lo: int, hi: int, kernel: str = "reduced") -> DataFrame:
    """The view over [lo:hi]: every right end is a path of its own, all at once, then one window per series."""
    return drop_redundant(path_levels(packed, lo, list(range(lo, hi + 1)), kernel))


def candidates(nrsky: DataFrame, i: int, j: int) -> DataFrame:
    """The rows of all intervals within [i:j]: prunes directories of left ends, skips row groups by right end."""
    return nrsky.where((F.col("lo") >= i) & (F.col("lo") <= j) & (F.col("hi") <= j))


def most_recent(nrsky: DataFrame) -> DataFrame:
    """(series_id, lo, hi): the minimal interval of greatest left end."""
    return nrsky.groupBy("series_id").agg(F.max(F.struct("lo", "hi")).alias("m")).select("series_id", "m.lo", "m.hi")


def bound_breaches(nrsky: DataFrame, w: int) -> DataFrame:
    """Series with more than w rows, or two rows with one left or right end: none, if the view is right."""
    per = nrsky.groupBy("series_id").agg(F.count("*").alias("n"), F.count_distinct("lo").alias("los"), F.count_distinct("hi").alias("his"))
    return per.where((F.col("n") > w) | (F.col("n") != F.col("los")) | (F.col("n") != F.col("his")))


def query(nrsky: DataFrame, packed: DataFrame, i: int, j: int, checks: str = "one") -> DataFrame:
    """(series_id) of the skyline on [i:j].

    A dominator of a candidate over the query equals it throughout its minimal interval, and then has that minimal interval itself. So rows are compared only
    with those of equal values on an equal interval; an interval that one series has alone settles it, with no look at the values.
    """
    rows = candidates(nrsky, i, j)
    crowded = rows.groupBy("lo", "hi").agg(F.count("*").alias("n")).where("n > 1").select("lo", "hi")
    single = rows.join(crowded, ["lo", "hi"], "left_anti").select("series_id")
    several = rows.join(crowded, ["lo", "hi"], "left_semi")
    settled = single.select(F.col("series_id").alias("s")).distinct()
    own = cut(packed, i, j).select("series_id", "vals")
    piece = F.slice("vals", (F.col("lo") - i + 1).cast("int"), (F.col("hi") - F.col("lo") + 1).cast("int"))
    valued = several.join(own, "series_id").select("lo", "hi", "series_id", piece.alias("tie"), "vals")
    groups = Window.partitionBy("lo", "hi", "tie")
    counted = valued.withColumn("n", F.count("*").over(groups))
    free = counted.where("n = 1").select("series_id")

    def one(t: pa.Table) -> pa.Table:
        return t.select(["series_id"]).take(pa.array(kernels.sort_filter(matrix(t["vals"]))))

    crowd = counted.where("n > 1").select("lo", "hi", "tie", "series_id", "vals")
    if checks == "one":  # a series already settled elsewhere, or by a smaller crowd, is not tested again, though it still tests others
        done = settled.unionByName(free.select(F.col("series_id").alias("s")))
        open_ = crowd.join(done, F.col("series_id") == F.col("s"), "left_anti").select("lo", "hi", "tie").distinct()
        crowd = crowd.join(open_, ["lo", "hi", "tie"], "left_semi")
    passed = crowd.groupBy("lo", "hi", "tie").applyInArrow(one, crowd.select("series_id").schema)
    return single.unionByName(free).unionByName(passed).distinct()


def intervals_touched(nrsky: DataFrame, i: int, j: int) -> DataFrame:
    """(intervals, stored_rows, answer_rows): the work of a query, apart from its answer."""
    rows = candidates(nrsky, i, j)
    m = j - i + 1
    return rows.agg(F.lit(m * (m + 1) // 2).cast("long").alias("intervals"), F.count("*").alias("stored_rows"), F.count_distinct("series_id").alias("answer_rows"))
