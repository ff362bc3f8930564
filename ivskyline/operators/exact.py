"""Skylines straight from the definition: quadratic, for small sets and as a check on everything else."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.dominance import dominates
from .assemble import cut


def antijoin_skyline(packed: DataFrame, i: int, j: int) -> DataFrame:
    """(series_id) of the series that no other dominates on [i:j]: an anti-join with the definition as its condition."""
    s = cut(packed, i, j).select("series_id", F.col("vals").alias("a"))
    q = cut(packed, i, j).select(F.col("vals").alias("b"))
    return s.join(q, dominates(F.col("b"), F.col("a")), "left_anti").select("series_id")


def dominance_pairs(packed: DataFrame, i: int, j: int) -> DataFrame:
    """(dominator, dominated) of all pairs on [i:j]."""
    s = cut(packed, i, j)
    a, b = s.select(F.col("series_id").alias("dominator"), F.col("vals").alias("a")), s.select(F.col("series_id").alias("dominated"), F.col("vals").alias("b"))
    return a.join(b, dominates(F.col("a"), F.col("b"))).select("dominator", "dominated")


def subintervals(spark, lo: int, hi: int) -> DataFrame:
    """(lo, hi) of all w(w+1)/2 intervals within [lo:hi]."""
    k = spark.range(lo, hi + 1).select(F.col("id").alias("lo"))
    return k.select("lo", F.explode(F.sequence(F.col("lo"), F.lit(hi).cast("long"))).alias("hi"))


def exact_cube(packed: DataFrame, lo: int, hi: int) -> DataFrame:
    """(lo, hi, series_id): the whole skyline of every interval, from the definition. The store that the compact view replaces."""
    spark = packed.sparkSession
    s = cut(packed, lo, hi)
    pieces = s.join(F.broadcast(subintervals(spark, lo, hi).select(F.col("lo").alias("i"), F.col("hi").alias("j"))))  # w(w+1)/2 rows
    pieces = pieces.select("i", "j", "series_id", F.slice("vals", (F.col("i") - lo + 1).cast("int"), (F.col("j") - F.col("i") + 1).cast("int")).alias("a"))
    q = pieces.select(F.col("i").alias("qi"), F.col("j").alias("qj"), F.col("a").alias("b"))
    held = pieces.join(q, (F.col("i") == F.col("qi")) & (F.col("j") == F.col("qj")) & dominates(F.col("b"), F.col("a")), "left_anti")
    return held.select(F.col("i").alias("lo"), F.col("j").alias("hi"), "series_id")


def exact_nrsky(packed: DataFrame, lo: int, hi: int) -> DataFrame:
    """(lo, hi, series_id): the intervals on which a series is in the skyline and on no smaller one inside."""
    cube = exact_cube(packed, lo, hi)
    inner = cube.select(F.col("lo").alias("a"), F.col("hi").alias("b"), F.col("series_id").alias("s"))
    smaller = (F.col("series_id") == F.col("s")) & (F.col("a") >= F.col("lo")) & (F.col("b") <= F.col("hi")) & ((F.col("a") != F.col("lo")) | (F.col("b") != F.col("hi")))
    return cube.join(inner, smaller, "left_anti")
