"""The experiments' data sets as observations (series_id, t, v) over the given tables, with exact integer values.

Each workload returns its dense packed series over [lo:hi]. Money is turned to whole cents before any sum, since dominance hangs on ties.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import TimeGrid
from ..operators.assemble import pack, running_totals, unpack
from .tables import load

MONTHS = TimeGrid("1995-01-01", "month")
YEARS = TimeGrid("1995-01-01", "year")
QUARTERS = TimeGrid("1995-01-01", "quarter")
WEEKS = TimeGrid("1995-01-01", "week")
DAYS = TimeGrid("2024-01-01", "day")
HOURS = TimeGrid("2024-01-01", "hour")

FIVE = {1: (4, 3, 2, 5, 5), 2: (5, 5, 1, 5, 5), 3: (2, 2, 5, 3, 4), 4: (1, 1, 3, 4, 2), 5: (3, 4, 4, 1, 3)}  # fixed values: five series over five timestamps


def cents(x: Column) -> Column:
    return F.round(x * 100).cast("long")


def _summed(df: DataFrame, key: Column, t: Column, v: Column, lo: int, hi: int) -> DataFrame:
    return df.select(key.cast("long").alias("series_id"), t.alias("t"), v.alias("v")).where(F.col("t").between(lo, hi)).groupBy("series_id", "t").agg(F.sum("v").alias("v"))


def k1(spark: SparkSession, d: str, lo: int = 1, hi: int = 344, level: str = "nation") -> DataFrame:
    """Order value of each nation, or region, by week."""
    orders = load(spark, d, "orders").select("o_custkey", "o_totalprice", "o_orderdate")
    own = load(spark, d, "customer").select("c_custkey", "c_nationkey")
    joined = orders.join(own, F.col("o_custkey") == F.col("c_custkey"))
    key = F.col("c_nationkey")
    if level == "region":
        nations = load(spark, d, "nation").select("n_nationkey", "n_regionkey")  # 25 rows, a fixed size
        joined, key = joined.join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey")), F.col("n_regionkey")
    return pack(_summed(joined, key, WEEKS.ordinal(F.col("o_orderdate")), cents(F.col("o_totalprice")), lo, hi), lo, hi)


def k2(spark: SparkSession, d: str, lo: int = 1, hi: int = 30) -> DataFrame:
    """Daily hits of each page."""
    events = load(spark, d, "events").select("ts", "props")
    page = F.get_json_object("props", "$.k").cast("int")
    return pack(_summed(events, page, DAYS.ordinal(F.col("ts")), F.lit(1).cast("long"), lo, hi), lo, hi)


def k2_users(spark: SparkSession, d: str, lo: int = 1, hi: int = 30) -> DataFrame:
    """Daily value of each user."""
    events = load(spark, d, "events").select("ts", "user_id", "value")
    return pack(_summed(events, F.col("user_id"), DAYS.ordinal(F.col("ts")), cents(F.col("value")), lo, hi), lo, hi)


def k2_types(spark: SparkSession, d: str, lo: int = 1, hi: int = 720) -> DataFrame:
    """Hourly count of each event type; series are named by the type."""
    events = load(spark, d, "events").select("ts", "event_type")
    hour = (F.datediff("ts", F.lit("2024-01-01")) * 24 + F.hour("ts") + 1).cast("long")
    counted = events.select(F.col("event_type").alias("series_id"), hour.alias("t")).where(F.col("t").between(lo, hi)).groupBy("series_id", "t").agg(F.count("*").alias("v"))
    return pack(counted, lo, hi)


def k3(spark: SparkSession, d: str, lo: int = 1, hi: int = 83, grid: TimeGrid = MONTHS) -> DataFrame:
    """Price times volume of each part, by month (or year)."""
    parts = load(spark, d, "part").select("p_partkey", "p_retailprice")
    items = load(spark, d, "lineitem").select("l_partkey", "l_quantity", "l_shipdate")
    t = grid.ordinal(F.col("l_shipdate"))
    volume = items.select("l_partkey", t.alias("t"), F.col("l_quantity").cast("long").alias("q")).where(F.col("t").between(lo, hi)).groupBy("l_partkey", "t").agg(F.sum("q").alias("q"))
    obs = volume.join(parts, F.col("l_partkey") == F.col("p_partkey")).select(F.col("l_partkey").alias("series_id"), "t", (cents(F.col("p_retailprice")) * F.col("q")).alias("v"))
    return pack(obs, lo, hi, parts.select(F.col("p_partkey").alias("series_id")))


def k3_years(spark: SparkSession, d: str, lo: int = 1, hi: int = 7) -> DataFrame:
    return k3(spark, d, lo, hi, YEARS)


def k3_running(spark: SparkSession, d: str, lo: int = 1, hi: int = 83, rows: int | None = None) -> DataFrame:
    """K3 as running totals, or as sums over the trailing months: few series stay ahead, as prices do."""
    return pack(running_totals(unpack(k3(spark, d, 1, hi)), rows), lo, hi)


def k4(spark: SparkSession, d: str, lo: int = 1, hi: int = 83) -> DataFrame:
    """Revenue of each supplier by month."""
    items = load(spark, d, "lineitem").select("l_suppkey", "l_extendedprice", "l_discount", "l_shipdate")
    revenue = cents(F.col("l_extendedprice")) * (F.lit(100) - F.round(F.col("l_discount") * 100).cast("long"))
    return pack(_summed(items, F.col("l_suppkey"), MONTHS.ordinal(F.col("l_shipdate")), revenue, lo, hi), lo, hi, load(spark, d, "supplier").select(F.col("s_suppkey").alias("series_id")))


def k5(spark: SparkSession, d: str, lo: int = 1, hi: int = 27) -> DataFrame:
    """Spend of each customer by quarter: sparse, so full of ties at zero."""
    orders = load(spark, d, "orders").select("o_custkey", "o_totalprice", "o_orderdate")
    return pack(_summed(orders, F.col("o_custkey"), QUARTERS.ordinal(F.col("o_orderdate")), cents(F.col("o_totalprice")), lo, hi), lo, hi, load(spark, d, "customer").select(F.col("c_custkey").alias("series_id")))


def k6(spark: SparkSession, d: str, sigma_tenths: int = 5, n: int | None = None, lo: int = 1, hi: int = 63) -> DataFrame:
    """Each series about a mean of its own, with noise of sigma: components of an embedding stand in for draws from a normal."""
    vectors = load(spark, d, "embeddings").select("vec_id", "embedding")
    if n is not None:
        vectors = vectors.where(F.col("vec_id") < n)
    e = lambda k: F.element_at("embedding", k).cast("double")
    sigma = sigma_tenths / 10
    value = lambda t: F.round(F.lit(1e6) * (F.lit(8.0) * e(F.lit(64)) + F.lit(sigma) * F.lit(8.0) * F.element_at("embedding", t).cast("double"))).cast("long")
    return vectors.select(F.col("vec_id").alias("series_id"), F.lit(lo).cast("long").alias("lo"), F.transform(F.sequence(F.lit(lo), F.lit(hi)), value).alias("vals"))


def k7(spark: SparkSession, d: str, lo: int = 1, hi: int = 64) -> DataFrame:
    """Embeddings as dense series."""
    value = lambda t: F.round(F.lit(1e6) * F.element_at("embedding", t).cast("double")).cast("long")
    return load(spark, d, "embeddings").select(F.col("vec_id").alias("series_id"), F.lit(lo).cast("long").alias("lo"), F.transform(F.sequence(F.lit(lo), F.lit(hi)), value).alias("vals"))


def k8(spark: SparkSession, d: str = "", lo: int = 1, hi: int = 5) -> DataFrame:
    """The five worked series."""
    rows = [(k, lo, list(v[lo - 1 : hi])) for k, v in FIVE.items()]
    return spark.createDataFrame(rows, "series_id long, lo long, vals array<bigint>")


def k9(spark: SparkSession, d: str, lo: int = 1, hi: int = 8, policy: str = "fill_zero") -> DataFrame:
    """Length of each turn of each conversation: series of unequal length, so the policy for gaps shows."""
    turns = load(spark, d, "conversations").select("conv_id", "turn", "text")
    obs = turns.groupBy(F.col("conv_id").alias("series_id"), (F.col("turn") + 1).alias("t")).agg(F.max(F.coalesce(F.char_length("text"), F.lit(0))).cast("long").alias("v"))
    return pack(obs, lo, hi, policy=policy)


def normal_draw(*keys) -> Column:
    """A standard normal value from the hash of its keys, so it is the same however the rows are dealt."""
    uniform = lambda salt: (F.pmod(F.xxhash64(*keys, F.lit(salt)), F.lit(1 << 52)).cast("double") + 1.0) / F.lit(float(1 << 52))
    return F.sqrt(-2.0 * F.log(uniform(1))) * F.cos(2.0 * F.pi() * uniform(2))


def normal_series(spark: SparkSession, n: int, w: int, sigma: float, seed: int = 1) -> DataFrame:
    """Generated series: a standard normal mean for each, values normal about it, in millionths."""
    key = F.col("id")
    values = F.transform(F.sequence(F.lit(1), F.lit(w)), lambda t: F.round(1e6 * (F.col("mu") + sigma * normal_draw(key, t, F.lit(seed)))).cast("long"))
    return spark.range(n).select("id", normal_draw(key, F.lit(0), F.lit(seed)).alias("mu")).select(key.alias("series_id"), F.lit(1).cast("long").alias("lo"), values.alias("vals"))
