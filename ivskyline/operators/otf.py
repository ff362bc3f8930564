"""The on-the-fly method: bounds from kept minima and maxima decide most series, the rest are compared at query time.

A series whose greatest value lies below another's least value on the interval is dominated. The greatest such least value over
the whole set is one aggregate, tau; series with a maximum below it are never compared. What remains goes through the ordered scan with early
stop inside each partition, and the partitions' candidates are merged.
"""

from __future__ import annotations

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import kernels, maxsketch, rangestats, rpst
from ..store import written
from .assemble import appended, cut
from .merge import matrix, settled


def bounded(packed: DataFrame, i: int, j: int, bound: str = "window", mins: DataFrame | None = None) -> DataFrame:
    """(series_id, vals over [i:j], s_max, s_min). bound: the maximum over the base window, or the tighter one over the interval.

    mins: (series_id, s_min) from an index; without it the slice is scanned.
    """
    greatest = F.array_max("vals") if bound == "window" else rangestats.interval_max(F.col("vals"), F.col("lo"), i, j)
    own = packed.select("series_id", F.slice("vals", (F.lit(i) - F.col("lo") + 1).cast("int"), j - i + 1).alias("slice"), greatest.alias("s_max"))
    if mins is None:
        return own.select("series_id", F.col("slice").alias("vals"), "s_max", F.array_min("slice").alias("s_min"))
    return own.join(mins, "series_id").select("series_id", F.col("slice").alias("vals"), "s_max", "s_min")


def threshold(stats: DataFrame) -> DataFrame:
    """(tau): the greatest least value."""
    return stats.agg(F.max("s_min").alias("tau"))


def candidates(packed: DataFrame, i: int, j: int, bound: str = "window", mins: DataFrame | None = None) -> DataFrame:
    """The rows that tau leaves. It comes in as a scalar subquery, with no trip to the driver."""
    stats = bounded(packed, i, j, bound, mins)
    return stats.where(F.col("s_max") >= threshold(stats).scalar())


def scanned(rows: DataFrame, counted: bool = False) -> DataFrame:
    """(series_id, vals) that the ordered scan with early stop keeps of each partition; counted adds the number examined and removed."""
    kept = rows.select("series_id", "vals").schema
    schema = "examined long, removed long, kept long" if counted else kept

    def run(batches):
        parts = [pa.Table.from_batches([b]) for b in batches if b.num_rows]
        if not parts:
            return
        t = pa.concat_tables(parts)
        counters = kernels.Counters()
        own = kernels.ordered_scan(matrix(t["vals"]), t["s_max"].to_numpy(), t["s_min"].to_numpy(), counters)
        if counted:
            yield pa.RecordBatch.from_arrays([pa.array([counters.examined]), pa.array([counters.removed]), pa.array([len(own)])], ["examined", "removed", "kept"])
        else:
            yield from t.select(["series_id", "vals"]).take(pa.array(own)).to_batches()

    return rows.mapInArrow(run, schema)


def query(packed: DataFrame, i: int, j: int, bound: str = "window", merge: str = "auto", mins: DataFrame | None = None) -> DataFrame:
    """(series_id) of the skyline on [i:j]."""
    return settled(written(scanned(candidates(packed, i, j, bound, mins)), "candidates"), merge)


def query_many(packed: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, series_id) for queries (query_id, lo, hi): all thresholds from one scan, then one group of candidates to a query.

    queries is a list that a user writes; its rows are broadcast. Groups are the candidates that survive tau.
    """
    asked = F.broadcast(queries.select("query_id", F.col("lo").alias("i"), F.col("hi").alias("j")))
    each = packed.withColumn("s_max", F.array_max("vals")).join(asked)
    own = each.select("query_id", "series_id", "s_max", F.slice("vals", (F.col("i") - F.col("lo") + 1).cast("int"), (F.col("j") - F.col("i") + 1).cast("int")).alias("vals"))
    own = own.withColumn("s_min", F.array_min("vals"))
    taus = own.groupBy("query_id").agg(F.max("s_min").alias("tau"))
    rest = own.join(F.broadcast(taus), "query_id").where("s_max >= tau").select("query_id", "series_id", "vals", "s_max", "s_min")  # one tau to a query

    def scan(group: pa.Table) -> pa.Table:
        return group.take(pa.array(kernels.ordered_scan(matrix(group["vals"]), group["s_max"].to_numpy(), group["s_min"].to_numpy())))

    def local(batches):
        """Each partition's own candidates of every query first, so that what meets in a query's group is local skylines."""
        parts = [pa.Table.from_batches([b]) for b in batches if b.num_rows]
        if parts:
            t = pa.concat_tables(parts)
            for q in t["query_id"].unique():
                yield from scan(t.filter(pc.equal(t["query_id"], q))).to_batches()

    kept = rest.mapInArrow(local, rest.schema)
    return kept.groupBy("query_id").applyInArrow(lambda g: scan(g).select(["query_id", "series_id"]), rest.select("query_id", "series_id").schema)


class OnTheFlyIndex:
    """What the method keeps for a base window: values, sketch and tree of each series.

    Each slide joins the new column by series alone; no other exchange is needed where both sides are bucketed by series_id.
    """

    def __init__(self, packed: DataFrame, t_c: int, w: int, sketches: DataFrame | None = None, trees: DataFrame | None = None):
        self.t_c, self.w = t_c, w
        self.packed = packed
        self.sketches = sketches if sketches is not None else written(packed.select("series_id", maxsketch.of_packed(F.col("vals"), F.col("lo")).alias("pairs")), "sketch")
        self.trees = trees if trees is not None else written(rpst.trees(packed, t_c, w), "trees")

    @classmethod
    def build(cls, packed: DataFrame, t_c: int, w: int) -> OnTheFlyIndex:
        return cls(written(cut(packed, t_c - w + 1, t_c), "window"), t_c, w)

    def slide(self, new: DataFrame) -> OnTheFlyIndex:
        t = self.t_c + 1
        packed = written(appended(self.packed, new, self.w), "window")
        value = new.select("series_id", F.col("v").alias("_v"))
        pushed = self.sketches.join(value, "series_id").select("series_id", maxsketch.push(F.col("pairs"), F.lit(t), F.col("_v"), F.lit(t - self.w + 1)).alias("pairs"))
        return OnTheFlyIndex(packed, t, self.w, written(pushed, "sketch"), written(rpst.slid(self.trees, new, t, self.w), "trees"))

    def maxima(self) -> DataFrame:
        return self.sketches.select("series_id", maxsketch.current_max(F.col("pairs")).alias("s_max"))

    def query(self, i: int, j: int, **options) -> DataFrame:
        return query(self.packed, i, j, mins=rpst.tree_min(self.trees, i, j, self.w), **options)

    def space(self) -> dict[str, float]:
        """Elements kept beside the raw n*w values: tree points and sketch pairs, each a value and a place."""
        n = self.packed.count()
        pairs = self.sketches.agg(F.sum(F.size("pairs"))).first()[0] or 0
        return {"series": n, "raw": n * self.w, "tree": n * self.w, "sketch": pairs}


def early_stop_report(packed: DataFrame, i: int, j: int, bound: str = "window") -> DataFrame:
    """(n, tau, survivors): how far the threshold cuts."""
    stats = bounded(packed, i, j, bound)
    tau = threshold(stats)
    kept = stats.agg(F.count("*").alias("n"), F.count(F.when(F.col("s_max") >= tau.scalar(), 1)).alias("survivors"))
    return kept.select("n", tau.scalar().alias("tau"), "survivors")


def maxima_of(packed: DataFrame) -> DataFrame:
    return packed.select("series_id", F.array_max("vals").alias("s_max"))


def least_of(packed: DataFrame, i: int, j: int, provider: str = "scan", w: int | None = None, t_c: int | None = None) -> DataFrame:
    """(series_id, s_min) on [i:j] by a scan, by block minima, or by trees over the window of w timestamps up to t_c."""
    if provider == "scan":
        return packed.select("series_id", rangestats.interval_min(F.col("vals"), F.col("lo"), i, j).alias("s_min"))
    if t_c is None or w is None:
        raise ValueError("an index needs its window")
    own = cut(packed, t_c - w + 1, t_c)
    if provider == "blocks":
        return own.select("series_id", rangestats.block_min(rangestats.block_minima(F.col("vals"), w), F.col("lo"), i, j).alias("s_min"))
    if provider == "rpst":
        return rpst.tree_min(rpst.trees(own, t_c, w), i, j, w)
    raise ValueError(provider)

