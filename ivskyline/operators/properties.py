"""Averages on subsets of timestamps, and the small analyst operators on answers."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .assemble import cut


def subsets(i: int, j: int, most: int = 6) -> list[list[int]]:
    """All non-empty subsets of the timestamps of [i:j]: 2**m - 1 of them, so only for short intervals."""
    m = j - i + 1
    if m > most:
        raise ValueError(f"{2**m - 1} subsets; name those you want")
    return [[i + k for k in range(m) if bits >> k & 1] for bits in range(1, 1 << m)]


def subset_average_winners(packed: DataFrame, chosen: list[list[int]], lo: int | None = None) -> DataFrame:
    """(subset, series_id): for each subset of timestamps, the series of greatest average if it is the only one. Every such series is in the skyline of any interval around the subset."""
    spark = packed.sparkSession
    rows = F.broadcast(spark.createDataFrame([(k, s) for k, s in enumerate(chosen)], "subset int, ts array<bigint>"))  # a list that the caller wrote
    each = packed.join(rows)
    total = F.aggregate("ts", F.lit(0).cast("long"), lambda a, t: a + F.element_at("vals", (t - F.col("lo") + 1).cast("int")))
    summed = each.select("subset", "series_id", total.alias("total"))
    best = summed.groupBy("subset").agg(F.max("total").alias("top"))
    won = summed.join(F.broadcast(best), "subset").where("total = top")
    return won.groupBy("subset").agg(F.count("*").alias("n"), F.min("series_id").alias("series_id")).where("n = 1").select("subset", "series_id")


def top_k(packed: DataFrame, sky: DataFrame, i: int, j: int, k: int) -> DataFrame:
    """(series_id, total) of the k skyline members of greatest sum over [i:j]; ties by id."""
    own = cut(packed, i, j).join(sky, "series_id", "left_semi")
    return own.select("series_id", F.aggregate("vals", F.lit(0).cast("long"), lambda a, x: a + x).alias("total")).orderBy(F.col("total").desc(), "series_id").limit(k)


def changes(before: DataFrame, after: DataFrame) -> DataFrame:
    """(series_id, change): who entered and who left between two answers."""
    entered = after.exceptAll(before).select("series_id", F.lit("entered").alias("change"))
    return entered.unionByName(before.exceptAll(after).select("series_id", F.lit("left").alias("change")))


def always_in(answers: list[DataFrame]) -> DataFrame:
    out = answers[0]
    for a in answers[1:]:
        out = out.intersect(a)
    return out


def wide(packed: DataFrame, i: int, j: int) -> DataFrame:
    """One column for each timestamp of [i:j], for display."""
    return packed.select("series_id", *[F.element_at("vals", (F.lit(t) - F.col("lo") + 1).cast("int")).alias(f"t{t}") for t in range(i, j + 1)])
