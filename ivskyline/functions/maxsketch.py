"""The suffix-maxima sketch: the pairs (t, v) that no later pair reaches. Its first value is the maximum over the window."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def build(obs: DataFrame) -> DataFrame:
    """(series_id, pairs) from (series_id, t, v): times ascending, so values descending. A value survives only if it is above every later one."""
    later = Window.partitionBy("series_id").orderBy("t").rowsBetween(1, Window.unboundedFollowing)
    kept = obs.withColumn("_later", F.max("v").over(later)).where(F.col("_later").isNull() | (F.col("v") > F.col("_later")))
    return kept.groupBy("series_id").agg(F.sort_array(F.collect_list(F.struct("t", "v"))).alias("pairs"))


def of_packed(vals: Column, lo: Column) -> Column:
    """The sketch of a packed series, by one pass from its end."""
    kind = "array<struct<t:bigint,v:bigint>>"
    pairs = F.reverse(F.transform(vals, lambda v, k: F.struct((lo + k).cast("bigint").alias("t"), v.alias("v"))))
    step = lambda out, p: F.when(F.size(out) == 0, F.array(p)).when(p["v"] > F.element_at(out, 1)["v"], F.concat(F.array(p), out)).otherwise(out)
    return F.aggregate(pairs, F.array().cast(kind), step)


def push(pairs: Column, t: Column, v: Column, lo: Column) -> Column:
    """The sketch after a slide: what has left the window or is no longer above the new value goes, and the new pair comes last."""
    return F.concat(F.filter(pairs, lambda p: (p["v"] > v) & (p["t"] >= lo)), F.array(F.struct(t.cast("bigint").alias("t"), v.alias("v"))))


def current_max(pairs: Column) -> Column:
    return F.element_at(pairs, 1)["v"]
