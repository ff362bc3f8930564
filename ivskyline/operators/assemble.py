"""From observations to packed series."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def pack(obs: DataFrame, lo: int, hi: int, entities: DataFrame | None = None, policy: str = "fill_zero", prefer: str = "max") -> DataFrame:
    """(series_id, lo, vals): one dense row for each series over [lo:hi].

    obs: (series_id, t, v), one row to a series and timestamp at most. entities: (series_id) of all series, silent ones too; without it, those
    in obs. policy: fill_zero puts 0 where a value is missing, carry_forward the last value before (the first after, at the start), reject fails.
    NaN always fails: it would rank above every number. prefer="min" turns values round. One shuffle, by series; entities join on the same key.
    """
    kind = obs.schema["v"].dataType.simpleString()
    v = F.col("v") if prefer == "max" else -F.col("v")
    if kind in ("double", "float"):
        v = F.when(F.isnan("v"), F.raise_error(F.lit("NaN in a series"))).otherwise(v)
    rows = obs.where(F.col("t").between(lo, hi) & F.col("series_id").isNotNull()).select("series_id", F.struct(F.col("t").cast("long").alias("t"), v.cast(kind).alias("v")).alias("p"))
    known = rows.groupBy("series_id").agg(F.map_from_entries(F.collect_list("p")).alias("known"))
    if entities is not None:
        known = entities.select("series_id").distinct().join(known, "series_id", "left")
    steps = F.sequence(F.lit(lo).cast("long"), F.lit(hi).cast("long"))
    blank = F.create_map().cast(f"map<bigint,{kind}>")
    seen = known.withColumn("known", F.coalesce("known", blank))
    if policy == "fill_zero":
        vals = F.transform(steps, lambda t: F.coalesce(F.element_at("known", t), F.lit(0).cast(kind)))
    elif policy == "reject":
        vals = F.transform(steps, lambda t: F.coalesce(F.element_at("known", t), F.raise_error(F.lit("missing value")).cast(kind)))
    elif policy == "carry_forward":
        raw = F.transform(steps, lambda t: F.element_at("known", t))
        first = F.element_at(F.filter(raw, lambda x: x.isNotNull()), 1)
        state = F.struct(first.alias("last"), F.array().cast(f"array<{kind}>").alias("out"))
        vals = F.aggregate(raw, state, lambda s, x: F.struct(F.coalesce(x, s["last"]).alias("last"), F.concat(s["out"], F.array(F.coalesce(x, s["last"]))).alias("out")), lambda s: s["out"])
    else:
        raise ValueError(policy)
    return seen.select("series_id", F.lit(lo).cast("long").alias("lo"), vals.cast(f"array<{kind}>").alias("vals"))


def unpack(packed: DataFrame) -> DataFrame:
    """(series_id, t, v) again."""
    return packed.select("series_id", "lo", F.posexplode("vals").alias("k", "v")).select("series_id", (F.col("lo") + F.col("k")).alias("t"), "v")


def cut(packed: DataFrame, i: int, j: int) -> DataFrame:
    """The packed series over [i:j] alone."""
    return packed.select("series_id", F.lit(i).cast("long").alias("lo"), F.slice("vals", (F.lit(i) - F.col("lo") + 1).cast("int"), j - i + 1).alias("vals"))


def chunked(obs: DataFrame, width: int) -> DataFrame:
    """(series_id, chunk, lo, vals): time-chunked packing, so a scan of [i:j] reads the chunks that overlap it only."""
    rows = obs.withColumn("chunk", F.floor((F.col("t") - 1) / width).cast("long"))
    return rows.groupBy("series_id", "chunk").agg(F.sort_array(F.collect_list(F.struct("t", "v"))).alias("p")).select("series_id", "chunk", (F.col("chunk") * width + 1).alias("lo"), F.col("p.v").alias("vals"))


def from_chunks(chunks: DataFrame, width: int, i: int, j: int) -> DataFrame:
    """The packed series over [i:j] from the chunks that overlap it."""
    first, last = (i - 1) // width, (j - 1) // width
    own = chunks.where(F.col("chunk").between(first, last))
    joined = own.groupBy("series_id").agg(F.flatten(F.transform(F.sort_array(F.collect_list(F.struct("chunk", "vals"))), lambda c: c["vals"])).alias("vals"))
    return cut(joined.select("series_id", F.lit(first * width + 1).cast("long").alias("lo"), "vals"), i, j)


def appended(packed: DataFrame, new: DataFrame, keep: int | None = None) -> DataFrame:
    """The packed series with one more timestamp from new (series_id, v); with keep, only the latest so many values."""
    both = packed.join(new.select("series_id", F.col("v").alias("_v")), "series_id", "left")
    kind = packed.schema["vals"].dataType.elementType.simpleString()
    grown = F.concat("vals", F.array(F.coalesce(F.col("_v").cast(kind), F.lit(0).cast(kind))))
    if keep is None:
        return both.select("series_id", "lo", grown.alias("vals"))
    return both.select("series_id", (F.col("lo") + F.size("vals") + 1 - keep).alias("lo"), F.slice(grown, F.lit(-keep), F.lit(keep)).alias("vals"))


def running_totals(obs: DataFrame, rows: int | None = None) -> DataFrame:
    """Sums over all timestamps so far, or over the last `rows` of them; obs must be dense."""
    w = Window.partitionBy("series_id").orderBy("t").rowsBetween(Window.unboundedPreceding if rows is None else 1 - rows, 0)
    return obs.select("series_id", "t", F.sum("v").over(w).alias("v"))
