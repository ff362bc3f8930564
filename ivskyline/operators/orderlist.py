"""The list of series in falling order of their window maximum, kept up as the window slides."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..store import written


def reinsert(order: list, greatest: dict) -> tuple[list, int]:
    """The old order sorted anew by insertion, and the number of inversions undone: near-sorted lists cost little. One machine's form."""
    out: list = []
    undone = 0
    for s in order:
        k = len(out)
        while k and (greatest[out[k - 1]], ) < (greatest[s], ):
            k -= 1
        undone += len(out) - k
        out.insert(k, s)
    return out, undone


def ranked(maxima: DataFrame, parts: int | None = None) -> DataFrame:
    """(series_id, s_max, position): the whole list, in ranges of s_max that are numbered side by side.

    Only the sizes of the ranges, one row to a range, meet in one task. A scan never needs positions; the threshold is enough for it.
    """
    order = [F.col("s_max").desc(), F.col("series_id")]
    n = parts or int(maxima.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = written(maxima.select("series_id", "s_max").repartitionByRange(n, *order).withColumn("part", F.spark_partition_id()), "ranges")
    sizes = dealt.groupBy("part").agg(F.count("*").alias("n"))
    before = sizes.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))
    own = F.row_number().over(Window.partitionBy("part").orderBy(*order))
    return dealt.join(before, "part").select("series_id", "s_max", (F.col("before") + own).cast("long").alias("position"))


def clustered(stats: DataFrame, parts: int) -> DataFrame:
    """Rows range-partitioned and sorted by s_max, so that a threshold skips files and row groups."""
    return stats.repartitionByRange(parts, F.col("s_max").desc()).sortWithinPartitions(F.col("s_max").desc())


def moved(before: DataFrame, after: DataFrame) -> DataFrame:
    """(series_id, old_max, s_max) of the series whose maximum changed in a slide: only these change places."""
    return after.join(before.select("series_id", F.col("s_max").alias("old_max")), "series_id").where("old_max <> s_max").select("series_id", "old_max", "s_max")
