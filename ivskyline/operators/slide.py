"""Keeping the view as the window slides by one timestamp.

1. The skyline of the new window: old members can only be beaten by series that are at least as high at the new timestamp and were no higher at the one
   that left; an outsider stays out while its witness, a series that dominates it, still does. Only old members and outsiders with a broken witness are tested.
2. Path levels ending at the new timestamp, over the new skyline and those that tie with a member there (or, sharper, that a member dominates while tying there).
3. Of the levels only those whose left end lies beyond the series' most recent minimal interval are new rows. Rows at the left end that left are dropped; all others stand.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import kernels
from ..model import BaseWindow
from ..store import written, written_together
from . import otf, views
from .assemble import cut
from .dnc import path_levels
from .merge import matrix

SLICE_BYTES = 16 << 20  # values that are broadcast at a time


def _slices(rows: DataFrame, size: int) -> Iterator[pa.Table]:
    """rows (series_id, vals, ..) in Arrow tables of about `size` bytes of values, one after another: the driver holds one at a time, however many there are."""
    r = rows.agg(F.count("*").alias("n"), F.max(F.size("vals")).alias("m")).first()
    parts = -(-r.n * ((r.m or 0) + 2) * 8 // size)
    for k in range(parts):
        part = rows if parts == 1 else rows.where(F.pmod(F.xxhash64("series_id"), F.lit(parts)) == k)
        if (held := part.toArrow()).num_rows:
            yield held


def _each_slice(rows: DataFrame, size: int, shared_of, scan) -> DataFrame | None:
    """The union of scan(broadcast) over the slices of rows. With several slices each scan ends, and its broadcast goes, before the next one is fetched."""
    out, slices = None, _slices(rows, size)
    part = next(slices, None)
    while part is not None:
        shared = rows.sparkSession.sparkContext.broadcast(shared_of(part))
        one = scan(shared)
        if out is not None or rows.count() > part.num_rows:
            one = written(one, "slice")
            shared.unpersist()
        out = one if out is None else out.unionByName(one)
        part = next(slices, None)
    return out


def _last_strict(winner: np.ndarray, loser: np.ndarray, lo: int) -> np.ndarray:
    gt = winner > loser
    return lo + gt.shape[1] - 1 - gt[:, ::-1].argmax(axis=1)


def dominators(targets: DataFrame, sources: DataFrame, lo: int, size: int = SLICE_BYTES) -> DataFrame:
    """(series_id, witness_id, last_strict_t): for each dominated target the dominator of greatest sum, one pass over the sources for each slice of targets.

    targets may carry `old`, the value that has just left the window, null where the first step's rule does not hold; sources then carry theirs.
    """
    kind = targets.schema["series_id"].dataType.simpleString()
    schema = f"series_id {kind}, witness_id {kind}, last_strict_t long, total double"

    def scan(shared):
        def run(batches):
            ids, values, old = shared.value
            known = np.array([o is not None for o in old])
            left = np.array([0 if o is None else o for o in old])
            for batch in batches:
                if not batch.num_rows:
                    continue
                v = matrix(batch.column(1))
                before = batch.column(2).to_numpy(zero_copy_only=False)
                step = max(1, kernels.CELL // len(v))
                for k in range(0, len(values), step):
                    own = slice(k, k + step)
                    allowed = (v[None, :, -1] >= values[own, None, -1]) & (~known[own, None] | (before[None, :] <= left[own, None]))
                    best = kernels.first_dominator(values[own], v, allowed)
                    hit = np.flatnonzero(best >= 0)
                    if len(hit):
                        winners = v[best[hit]]
                        yield pa.RecordBatch.from_arrays([pa.array([ids[k + h] for h in hit], batch.column(0).type), batch.column(0).take(pa.array(best[hit])), pa.array(_last_strict(winners, values[own][hit], lo), pa.int64()), pa.array(winners.sum(axis=1, dtype=float))], ["series_id", "witness_id", "last_strict_t", "total"])

        return sources.select("series_id", "vals", "old").mapInArrow(run, schema)

    return _strongest(_each_slice(targets, size, lambda part: (part["series_id"].to_pylist(), matrix(part["vals"]), part["old"].to_pylist()), scan), targets)


def witnesses(packed: DataFrame, sky: DataFrame, lo: int, hi: int, size: int = SLICE_BYTES) -> DataFrame:
    """(series_id, witness_id, last_strict_t) of every series outside the skyline: some member dominates it. Members are broadcast slice by slice."""
    own = cut(packed, lo, hi).select("series_id", "vals")
    rest = own.join(sky, "series_id", "left_anti")
    kind = packed.schema["series_id"].dataType.simpleString()

    def scan(shared):
        def run(batches):
            ids, members = shared.value
            for batch in batches:
                if batch.num_rows:
                    v = matrix(batch.column(1))
                    best = kernels.first_dominator(v, members)
                    hit = np.flatnonzero(best >= 0)
                    winners = members[best[hit]]
                    if len(hit):
                        yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(hit)), ids.take(pa.array(best[hit])), pa.array(_last_strict(winners, v[hit], lo), pa.int64()), pa.array(winners.sum(axis=1, dtype=float))], ["series_id", "witness_id", "last_strict_t", "total"])

        return rest.mapInArrow(run, f"series_id {kind}, witness_id {kind}, last_strict_t long, total double")

    return _strongest(_each_slice(own.join(sky, "series_id", "left_semi"), size, lambda part: (part["series_id"].combine_chunks(), matrix(part["vals"])), scan), packed)


def _strongest(found: DataFrame | None, series: DataFrame) -> DataFrame:
    """(series_id, witness_id, last_strict_t) of the dominator of greatest sum."""
    kind = series.schema["series_id"].dataType.simpleString()
    if found is None:
        return series.sparkSession.createDataFrame([], f"series_id {kind}, witness_id {kind}, last_strict_t long")
    best = found.groupBy("series_id").agg(F.max(F.struct("total", "witness_id", "last_strict_t")).alias("m"))
    return best.select("series_id", "m.witness_id", "m.last_strict_t")


def surviving_pairs(packed: DataFrame, members: DataFrame, w_lo: int, t_new: int) -> DataFrame:
    """(series_id, rival): pairs of an old member and another series that the first step's rule leaves. packed covers the value that leaves and the new one.

    A range join of two scalars, meant for reports and small sets; the slide applies the rule inside its kernel.
    """
    first, last = (F.lit(w_lo) - F.col("lo") + 1).cast("int"), (F.lit(t_new) - F.col("lo") + 1).cast("int")
    s = packed.join(members, "series_id", "left_semi").select("series_id", F.element_at("vals", first).alias("s_old"), F.element_at("vals", last).alias("s_new"))
    q = packed.select(F.col("series_id").alias("rival"), F.element_at("vals", first).alias("q_old"), F.element_at("vals", last).alias("q_new"))
    return s.join(q, (F.col("series_id") != F.col("rival")) & (F.col("q_new") >= F.col("s_new")) & (F.col("q_old") <= F.col("s_old"))).select("series_id", "rival")


def still_witnessed(witness: DataFrame, new: DataFrame, lo: int, t: int) -> DataFrame:
    """witness rows that hold after the slide, brought up to date: the witness is no lower at the new timestamp, and its last strict lead lies within the window."""
    s = new.select("series_id", F.col("v").alias("sv"))
    q = new.select(F.col("series_id").alias("witness_id"), F.col("v").alias("qv"))
    both = witness.join(s, "series_id").join(q, "witness_id")
    last = F.when(F.col("qv") > F.col("sv"), F.lit(t)).otherwise(F.col("last_strict_t")).cast("long")
    return both.where(F.col("qv") >= F.col("sv")).select("series_id", "witness_id", last.alias("last_strict_t")).where(F.col("last_strict_t") >= lo)


def path_candidates(packed: DataFrame, sky: DataFrame, lo: int, t: int, mode: str = "tie_dominated") -> DataFrame:
    """(series_id) that the levels need: the window's skyline, and others that tie with a member at t.

    mode tie takes all of those; tie_dominated only those that a tying member dominates over the window, the only ones that the skyline can have shut out by the tie. Many
    series tie at zero in sparse data, so the second is the default. Ties are found by an equi-join on the value; inside one value the members' skyline does the test.
    """
    own = cut(packed, lo, t).select("series_id", "vals", F.element_at("vals", -1).alias("now"))
    members = own.join(sky, "series_id", "left_semi")
    others = own.join(sky, "series_id", "left_anti").join(members.select("now").distinct(), "now", "left_semi")
    if mode == "tie":
        return sky.select("series_id").unionByName(others.select("series_id"))

    def one(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows or not right.num_rows:
            return left.select(["series_id"]).slice(0, 0)
        lost = kernels.dominated(matrix(left["vals"]), matrix(right["rivals"]))
        return left.select(["series_id"]).filter(pa.array(lost))

    # a value that very many share is dealt over salts; its members go to each
    salts = 16
    left = others.select("series_id", "vals", "now", F.pmod(F.xxhash64("series_id"), F.lit(salts)).alias("salt"))
    right = members.select(F.col("vals").alias("rivals"), F.col("now").alias("at"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))).alias("part"))
    beaten = left.groupBy("now", "salt").cogroup(right.groupBy("at", "part")).applyInArrow(one, sky.select("series_id").schema)
    return sky.select("series_id").unionByName(beaten)


@dataclass
class View:
    """The view of a base window and what its upkeep needs. packed covers the window and, before it, nothing."""

    window: BaseWindow
    packed: DataFrame
    nrsky: DataFrame
    recent: DataFrame  # (series_id, lo): left end of the most recent minimal interval
    sky: DataFrame
    witness: DataFrame

    def query(self, i: int, j: int, checks: str = "one") -> DataFrame:
        self.window.check(i, j)
        return views.query(self.nrsky, self.packed, i, j, checks)


def start(packed: DataFrame, t_c: int, w: int, kernel: str = "reduced") -> View:
    window = BaseWindow(t_c, w)
    own = written(cut(packed, window.lo, t_c), "window")
    nrsky = written(views.build(own, window.lo, t_c, kernel), "view")
    sky = written(otf.query(own, window.lo, t_c), "skyline")
    return View(window, own, nrsky, views.most_recent(nrsky).select("series_id", "lo"), sky, written(witnesses(own, sky, window.lo, t_c), "witness"))


def advance(view: View, new: DataFrame, reduce: bool = True, mode: str = "tie_dominated", kernel: str = "reduced", counters: dict | None = None) -> View:
    """The view after timestamp t_c + 1 with new values (series_id, v). reduce=False skips the first two steps' cuts: levels over all series."""
    old = view.window
    window = old.slide()
    t, lo = window.t_c, window.lo
    kind = view.packed.schema["vals"].dataType.elementType.simpleString()
    value = new.select("series_id", F.col("v").cast(kind).alias("v"))
    both = view.packed.join(value, "series_id").select("series_id", F.concat("vals", F.array("v")).alias("vals"))
    spark = view.packed.sparkSession
    step = written_together(
        spark,
        window=both.select("series_id", F.lit(lo).cast("long").alias("lo"), F.slice("vals", 2, window.w).alias("vals"), F.element_at("vals", 1).alias("old")),
        held=still_witnessed(view.witness, value, lo, t),
    )
    grown, held = step["window"], step["held"]
    packed = grown.select("series_id", "lo", "vals")
    # 1: the new window's skyline
    members = grown.join(view.sky, "series_id", "left_semi").select("series_id", "vals", "old")
    broken = grown.join(view.sky, "series_id", "left_anti").join(held, "series_id", "left_anti").select("series_id", "vals", F.lit(None).cast(kind).alias("old"))
    suspects = written(members.unionByName(broken), "suspects")
    beaten = written(dominators(suspects, grown, lo), "beaten")
    step = written_together(spark, skyline=suspects.select("series_id").join(beaten, "series_id", "left_anti"), witness=held.unionByName(beaten))
    sky, witness = step["skyline"], step["witness"]
    # 2: levels of the path that ends at t
    if reduce:
        entering = written(path_candidates(packed, sky, lo, t, mode), "entering")
        source = packed.join(entering, "series_id", "left_semi")
    else:
        entering, source = packed.select("series_id"), packed
    levels = path_levels(source, lo, [t], "shared" if reduce and kernel == "reduced" else kernel)
    # 3: those that are new
    recent = view.recent.select("series_id", F.col("lo").alias("newest"))
    fresh = written(levels.join(recent, "series_id", "left").where(F.col("newest").isNull() | (F.col("k") > F.col("newest"))).select(F.col("k").alias("lo"), "hi", "series_id"), "fresh")
    latest = view.recent.unionByName(fresh.select("series_id", "lo")).groupBy("series_id").agg(F.max("lo").alias("lo"))
    step = written_together(spark, view=expire(view.nrsky, lo).unionByName(fresh), recent=latest)
    if counters is not None:
        counters |= {"members": members.count(), "broken": broken.count(), "entering": entering.count(), "fresh": fresh.count()}
    return View(window, packed, step["view"], step["recent"], sky, witness)


def catch_up(view: View, news: list[DataFrame], kernel: str = "reduced") -> View:
    """The view after several timestamps at once: every new right end is a path of its own, side by side, and one window per series finds the new rows."""
    if not news:
        return view
    window = view.window.slide(len(news))
    lo, t = window.lo, window.t_c
    kind = view.packed.schema["vals"].dataType.elementType.simpleString()
    columns = None
    for k, new in enumerate(news):
        one = new.select("series_id", F.lit(k).alias("k"), F.col("v").cast(kind).alias("v"))
        columns = one if columns is None else columns.unionByName(one)
    added = columns.groupBy("series_id").agg(F.transform(F.sort_array(F.collect_list(F.struct("k", "v"))), lambda p: p["v"]).alias("added"))
    grown = view.packed.join(added, "series_id").select("series_id", F.concat("vals", "added").alias("vals"))
    packed = written(grown.select("series_id", F.lit(lo).cast("long").alias("lo"), F.slice("vals", -window.w, window.w).alias("vals")), "window")
    levels = path_levels(packed, lo, list(range(max(lo, view.window.t_c + 1), t + 1)), kernel)
    known = view.recent.select(F.lit(view.window.t_c).cast("long").alias("hi"), F.col("lo").alias("k"), "series_id")
    fresh = written(views.drop_redundant(levels.unionByName(known)).where(F.col("hi") > view.window.t_c), "fresh")
    nrsky = written(expire(view.nrsky, lo).unionByName(fresh.select(*view.nrsky.columns)), "view")
    latest = view.recent.unionByName(fresh.select("series_id", "lo")).groupBy("series_id").agg(F.max("lo").alias("lo"))
    sky = written(otf.query(packed, lo, t), "skyline")
    return View(window, packed, nrsky, written(latest, "recent"), sky, written(witnesses(packed, sky, lo, t), "witness"))


def expire(nrsky: DataFrame, lo: int) -> DataFrame:
    """Rows whose interval still lies in the window; laid out by left end, this drops one directory."""
    return nrsky.where(F.col("lo") >= lo)
