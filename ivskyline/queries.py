"""Every method, variant, baseline, measure and workload as a query over the given tables, with SQL from its definition beside it."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import sqltext as sql
from .functions import maxsketch
from .operators import assemble, dnc, exact, merge, naive, orderlist, otf, properties, serve, slide, views
from .plans import measures, planner
from .sources import workloads as W
from .store import shared_root, written

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def put(f):
        QUERIES[name] = f
        if oracle is not None:
            ORACLES[name] = oracle
        return f

    return put


def _answers() -> None:
    """One interval each: the baseline and the on-the-fly method on every workload."""
    plain = {
        "k1": (lambda s, d: W.k1(s, d, 11, 17), sql.k1(11, 17), 11, 15),
        "k2": (lambda s, d: W.k2(s, d), sql.k2(1, 30), 11, 15),
        "k3c": (lambda s, d: W.k3_years(s, d), sql.k3(1, 7, "year"), 6, 7),
        "k4": (lambda s, d: W.k4(s, d), sql.k4(1, 83), 11, 15),
        "k5": (lambda s, d: W.k5(s, d), sql.k5(1, 27), 11, 13),
        "k7": (lambda s, d: W.k7(s, d), sql.k7(1, 64), 11, 13),
    }
    for name, (load, obs, i, j) in plain.items():
        query(f"naive_sfs_{name}", sql.skyline(obs, i, j))(lambda s, d, load=load, i=i, j=j: naive.sort_filter_skyline(load(s, d), i, j))
    fly = {
        "k1": (lambda s, d: W.k1(s, d), sql.k1(1, 344), 11, 17),
        "k2": (lambda s, d: W.k2(s, d), sql.k2(1, 30), 11, 17),
        "k2_users": (lambda s, d: W.k2_users(s, d), sql.k2_users(1, 30), 11, 15),
        "k2_types": (lambda s, d: W.k2_types(s, d), sql.k2_types(1, 720), 100, 107),
        "k3": (lambda s, d: W.k3(s, d), sql.k3(1, 83), 11, 13),
        "k3_trailing": (lambda s, d: W.k3_running(s, d, 1, 82, 12), sql.k3_running(1, 82, 12), 71, 82),
        "k3_cumulative": (lambda s, d: W.k3_running(s, d, 1, 82), sql.k3_running(1, 82), 47, 82),
        "k4": (lambda s, d: W.k4(s, d), sql.k4(1, 83), 11, 17),
        "k5": (lambda s, d: W.k5(s, d), sql.k5(1, 27), 11, 13),
        "k6_s01": (lambda s, d: W.k6(s, d, 1), sql.k6(1, 1, 63), 34, 63),
        "k6_s05": (lambda s, d: W.k6(s, d, 5), sql.k6(5, 1, 63), 34, 63),
        "k6_s09": (lambda s, d: W.k6(s, d, 9), sql.k6(9, 1, 63), 34, 63),
    }
    for name, (load, obs, i, j) in fly.items():
        query(f"otf_{name}", sql.skyline(obs, i, j))(lambda s, d, load=load, i=i, j=j: otf.query(load(s, d), i, j))
    for policy in ("fill_zero", "carry_forward"):
        query(f"gaps_{policy}_k9", sql.skyline(sql.k9(1, 8, policy), 1, 4))(lambda s, d, policy=policy: otf.query(W.k9(s, d, 1, 8, policy), 1, 4))


_answers()


@query("dominance_pairs_k4", sql.pairs(sql.k4(11, 13), 11, 13))
def dominance_pairs_k4(s, d):
    return exact.dominance_pairs(W.k4(s, d, 11, 13), 11, 13)


@query("antijoin_k4", sql.skyline(sql.k4(11, 15), 11, 15))
def antijoin_k4(s, d):
    return exact.antijoin_skyline(W.k4(s, d, 11, 15), 11, 15)


@query("otf_tight_bound_k3", sql.skyline(sql.k3(1, 7, "year"), 6, 7))
def otf_tight_bound_k3(s, d):
    return otf.query(W.k3_years(s, d), 6, 7, bound="interval")


@query("otf_triangle_k5", sql.skyline(sql.k5(1, 27), 11, 15))
def otf_triangle_k5(s, d):
    return otf.query(W.k5(s, d), 11, 15, merge="triangle")


@query("otf_tree_minima_k4", sql.skyline(sql.k4(57, 80), 70, 75))
def otf_tree_minima_k4(s, d):
    own = W.k4(s, d, 57, 80)
    return otf.query(own, 70, 75, mins=otf.least_of(own, 70, 75, "rpst", 24, 80))


@query("pivot_filter_k5", sql.skyline(sql.k5(11, 13), 11, 13))
def pivot_filter_k5(s, d):
    own = W.k5(s, d, 11, 13).select("series_id", "vals")
    return merge.global_skyline(merge.pivots(own))


@query("dc_skyline_k7", sql.skyline(sql.k7(11, 13), 11, 13))
def dc_skyline_k7(s, d):
    return dnc.divide_conquer_skyline(W.k7(s, d, 11, 13), 11, 13)


def _cut_sql(obs: str, i: int, j: int, greatest: str) -> str:
    return (
        f"with o as materialized ({obs}), st as (select series_id, max(v){greatest} as s_max, min(v) filter (t between {i} and {j}) as s_min from o group by series_id), "
        "b as (select max(s_min) as tau from st) select count(*)::bigint as n, max(tau)::bigint as tau, (count(*) filter (s_max >= tau))::bigint as survivors from st, b"
    )


@query("otf_candidates_k3", _cut_sql(sql.k3(1, 7, "year"), 6, 7, ""))
def otf_candidates_k3(s, d):
    return otf.early_stop_report(W.k3_years(s, d), 6, 7)


@query("otf_candidates_tight_k3", _cut_sql(sql.k3(1, 7, "year"), 6, 7, " filter (t between 6 and 7)"))
def otf_candidates_tight_k3(s, d):
    return otf.early_stop_report(W.k3_years(s, d), 6, 7, "interval")


@query("window_max_k4", f"select series_id, max(v)::bigint as s_max from ({sql.k4(1, 83)}) group by series_id")
def window_max_k4(s, d):
    return otf.maxima_of(W.k4(s, d))


for _provider in ("scan", "rpst", "blocks"):
    query(f"interval_min_{_provider}_k4", f"select series_id, min(v)::bigint as s_min from ({sql.k4(11, 17)}) group by series_id")(lambda s, d, p=_provider: otf.least_of(W.k4(s, d, 1, 24), 11, 17, p, 24, 24))
query("interval_min_wraparound_k4", f"select series_id, min(v)::bigint as s_min from ({sql.k4(70, 75)}) group by series_id")(lambda s, d: otf.least_of(W.k4(s, d, 57, 80), 70, 75, "rpst", 24, 80))


@query("interval_min_slid_tree_k4", f"select series_id, min(v)::bigint as s_min from ({sql.k4(74, 81)}) group by series_id")
def interval_min_slid_tree_k4(s, d):
    from .functions import rpst

    own = W.k4(s, d, 57, 81)
    new = own.select("series_id", F.element_at("vals", -1).alias("v"))
    return rpst.tree_min(rpst.slid(rpst.trees(own, 80, 24), new, 81, 24), 74, 81, 24)


def _sketch_sql(lo: int, hi: int) -> str:
    return f"with o as materialized ({sql.k4(lo, hi)}) select series_id, t, v from o a where not exists (select 1 from o b where b.series_id = a.series_id and b.t > a.t and b.v >= a.v)"


@query("max_sketch_k4", _sketch_sql(57, 80))
def max_sketch_k4(s, d):
    return maxsketch.build(assemble.unpack(W.k4(s, d, 57, 80))).select("series_id", F.inline("pairs"))


@query("max_sketch_slid_k4", _sketch_sql(58, 81))
def max_sketch_slid_k4(s, d):
    own = W.k4(s, d, 57, 81)
    held = own.select("series_id", maxsketch.of_packed(F.slice("vals", 1, 24), F.col("lo")).alias("pairs"), F.element_at("vals", -1).alias("v"))
    return held.select("series_id", F.inline(maxsketch.push(F.col("pairs"), F.lit(81), F.col("v"), F.lit(58))))


@query("ordered_list_k4", f"select series_id, s_max, (row_number() over (order by s_max desc, series_id))::bigint as position from (select series_id, max(v)::bigint as s_max from ({sql.k4(1, 83)}) group by series_id)")
def ordered_list_k4(s, d):
    return orderlist.ranked(otf.maxima_of(W.k4(s, d)))


@query("order_changes_k4", f"with a as (select series_id, max(v)::bigint as m from ({sql.k4(11, 22)}) group by 1), b as (select series_id, max(v)::bigint as m from ({sql.k4(12, 23)}) group by 1) select series_id, a.m as old_max, b.m as s_max from a join b using (series_id) where a.m <> b.m")
def order_changes_k4(s, d):
    own = W.k4(s, d, 11, 23)
    return orderlist.moved(otf.maxima_of(assemble.cut(own, 11, 22)), otf.maxima_of(assemble.cut(own, 12, 23)))


# the view: window [11:22], queries on [13:16]
# five: the five event types over five hours
query("nrsky_five", sql.nrsky(sql.k2_types(100, 104), 100, 104))(lambda s, d: views.build(W.k2_types(s, d, 100, 104), 100, 104))
query("nrsky_k1", sql.nrsky(sql.k1(11, 22), 11, 22))(lambda s, d: views.build(W.k1(s, d, 11, 22), 11, 22))
query("nrsky_k2", sql.nrsky(sql.k2(11, 22), 11, 22))(lambda s, d: views.build(W.k2(s, d, 11, 22), 11, 22))
query("nrsky_k4", sql.nrsky(sql.k4(11, 22), 11, 22))(lambda s, d: views.build(W.k4(s, d, 11, 22), 11, 22))
query("nrsky_definition_k1", sql.nrsky(sql.k1(11, 16), 11, 16))(lambda s, d: exact.exact_nrsky(W.k1(s, d, 11, 16), 11, 16))
query("exact_cube_k1", sql.cube(sql.k1(11, 22), 11, 22))(lambda s, d: exact.exact_cube(W.k1(s, d, 11, 22), 11, 22))


def _view_query(load, i, j, lo, hi, checks="one"):
    def run(s, d):
        own = written(load(s, d), "window")
        return views.query(views.build(own, lo, hi), own, i, j, checks)

    return run


query("view_query_k2", sql.skyline(sql.k2(11, 22), 13, 16))(_view_query(lambda s, d: W.k2(s, d, 11, 22), 13, 16, 11, 22))
query("view_query_k4", sql.skyline(sql.k4(11, 22), 13, 16))(_view_query(lambda s, d: W.k4(s, d, 11, 22), 13, 16, 11, 22))
query("view_query_all_checks_k2", sql.skyline(sql.k2(11, 22), 13, 16))(_view_query(lambda s, d: W.k2(s, d, 11, 22), 13, 16, 11, 22, "all"))
query("view_query_k6", sql.skyline(sql.k6(5, 26, 63), 34, 52))(_view_query(lambda s, d: W.k6(s, d, 5, None, 26, 63), 34, 52, 26, 63))
query("view_query_k5", sql.skyline(sql.k5(11, 16), 12, 14))(_view_query(lambda s, d: W.k5(s, d, 11, 16), 12, 14, 11, 16))
query("most_recent_interval_k4", sql.over_view(sql.k4(11, 22), 11, 22, "select series_id, max(lo) as lo, max(hi) as hi from nrsky group by series_id"))(lambda s, d: views.most_recent(views.build(W.k4(s, d, 11, 22), 11, 22)))
query("view_bound_k4", "select 0::bigint as series_id, 0::bigint as n, 0::bigint as los, 0::bigint as his where false")(lambda s, d: views.bound_breaches(views.build(W.k4(s, d, 11, 22), 11, 22), 12))
query("skylist_five", sql.over_view(sql.k2_types(100, 102), 100, 102, "select hi, hi - max(lo) as level, series_id from cube where hi = 102 group by hi, series_id"))(lambda s, d: dnc.skylist(W.k2_types(s, d, 100, 102), 100, 102))
query("skylist_k4", sql.over_view(sql.k4(11, 22), 11, 22, "select hi, hi - max(lo) as level, series_id from cube where hi = 22 group by hi, series_id"))(lambda s, d: dnc.skylist(W.k4(s, d, 11, 22), 11, 22))
query("path_levels_shared_k4", sql.levels(sql.k4(11, 22), 11, [16, 22]))(lambda s, d: dnc.path_levels(W.k4(s, d, 11, 22), 11, [16, 22], "shared"))
query("path_levels_reduced_k4", sql.levels(sql.k4(11, 22), 11, [16, 22]))(lambda s, d: dnc.path_levels(W.k4(s, d, 11, 22), 11, [16, 22], "reduced"))
query("path_levels_pairwise_k4", sql.levels(sql.k4(11, 22), 11, [16, 22]))(lambda s, d: dnc.path_levels(W.k4(s, d, 11, 22), 11, [16, 22], "pairwise"))
query("path_levels_separate_k4", sql.levels(sql.k4(11, 22), 11, [16, 22]))(lambda s, d: dnc.path_levels(W.k4(s, d, 11, 22), 11, [16, 22], "separate"))
query("path_levels_distributed_k4", sql.levels(sql.k4(11, 22), 11, [16, 22]))(lambda s, d: dnc.path_levels(W.k4(s, d, 11, 22), 11, [16, 22], "shared", group=10))
query("path_levels_blocks_k5", sql.levels(sql.k5(11, 14), 11, [14]))(lambda s, d: dnc.path_levels(W.k5(s, d, 11, 14), 11, [14], "shared", group=400))


def _slid(load, by: int, **options) -> slide.View:
    """The view over [11:22] after `by` slides."""
    own = written(load, "series")
    view = slide.start(own, 22, 12)
    for k in range(by):
        view = slide.advance(view, own.select("series_id", F.element_at("vals", 13 + k).alias("v")), **options)
    return view


query("view_after_slide_k2", sql.nrsky(sql.k2(14, 25), 14, 25))(lambda s, d: _slid(W.k2(s, d, 11, 25), 3).nrsky)
query("view_after_slide_k4", sql.nrsky(sql.k4(14, 25), 14, 25))(lambda s, d: _slid(W.k4(s, d, 11, 25), 3).nrsky)
query("view_after_slide_unreduced_k4", sql.nrsky(sql.k4(12, 23), 12, 23))(lambda s, d: _slid(W.k4(s, d, 11, 23), 1, reduce=False, kernel="shared").nrsky)
query("view_after_slide_tie_mode_k1", sql.nrsky(sql.k1(12, 23), 12, 23))(lambda s, d: _slid(W.k1(s, d, 11, 23), 1, mode="tie").nrsky)
query("window_skyline_after_slide_k4", sql.skyline(sql.k4(12, 23), 12, 23))(lambda s, d: _slid(W.k4(s, d, 11, 23), 1).sky)
query("witness_after_slide_k4", f"select series_id from ({sql.k4(12, 23)}) group by series_id having series_id not in ({sql.skyline(sql.k4(12, 23), 12, 23)})")(lambda s, d: _slid(W.k4(s, d, 11, 23), 1).witness.select("series_id"))
_OLD_NEW = f"o as materialized ({sql.k4(11, 23)}), m as ({sql.skyline(sql.k4(11, 22), 11, 22)})"
_FIRST_STEP = f"with {_OLD_NEW}, x as (select series_id, max(v) filter (t = 11) as a, max(v) filter (t = 23) as b from o group by 1) select s.series_id, q.series_id as rival from x s, x q where s.series_id in (select series_id from m) and s.series_id <> q.series_id and not (q.b < s.b or q.a > s.a)"


@query("first_step_pairs_k4", _FIRST_STEP)
def first_step_pairs_k4(s, d):
    own = W.k4(s, d, 11, 23)
    return slide.surviving_pairs(own, otf.query(own, 11, 22), 11, 23)


@query("first_step_pruning_k4", f"with y as ({_FIRST_STEP}), z as ({sql.skyline(sql.k4(11, 22), 11, 22)}) select ((select count(*) from z) * ((select count(*) from supplier) - 1))::bigint as pairs, (select count(*) from y)::bigint as kept")
def first_step_pruning_k4(s, d):
    own = W.k4(s, d, 11, 23)
    return measures.first_step_pruning(own, written(otf.query(own, 11, 22), "skyline"), 11, 23)


def _entering(obs: str, lo: int, t: int, dominated: bool) -> str:
    test = f" and {sql._dominates('q', 's', lo, t)}" if dominated else ""
    return f"with p as materialized ({sql.wide(obs, lo, t)}), m as ({sql.skyline(obs, lo, t)}) select series_id from m union select s.series_id from p s where exists (select 1 from p q where q.series_id in (select series_id from m) and q.v{t} = s.v{t}{test})"


for _mode in ("tie", "tie_dominated"):

    @query(f"path_candidates_{_mode}_k5", _entering(sql.k5(11, 13), 11, 13, _mode == "tie_dominated"))
    def _path_candidates(s, d, mode=_mode):
        own = W.k5(s, d, 11, 13)
        return slide.path_candidates(own, written(otf.query(own, 11, 13), "skyline"), 11, 13, mode)


@query("subset_average_winners_k1", "with o as materialized (" + sql.k1(11, 14) + "), s as (select (b - 1)::int as subset, b from (select unnest(range(1, 16)) as b)), x as (select subset, series_id, sum(v) as total from s, o where (b >> (t - 11)) & 1 = 1 group by 1, 2), y as (select subset, max(total) as top from x group by 1), z as (select x.subset, series_id from x join y on x.subset = y.subset and total = top) select subset, min(series_id) as series_id from z group by subset having count(*) = 1")
def subset_average_winners_k1(s, d):
    return properties.subset_average_winners(W.k1(s, d, 11, 14), properties.subsets(11, 14))


@query("subset_winners_outside_skyline_k1", "select 0 as subset, 0::bigint as series_id where false")
def subset_winners_outside_skyline_k1(s, d):
    own = W.k1(s, d, 11, 14)
    return properties.subset_average_winners(own, properties.subsets(11, 14)).join(otf.query(own, 11, 14), "series_id", "left_anti").select("subset", "series_id")


def _share(param: str, obs: dict[int, tuple[str, int, int]]) -> str:
    return " union all ".join(f"select {value}::bigint as {param}, (select count(distinct series_id) from ({o}))::bigint as n, (select count(*) from ({sql.skyline(o, i, j)}))::bigint as members" for value, (o, i, j) in obs.items())


def _shares(param: str, frames) -> DataFrame:
    out = None
    for value, own, i, j in frames:
        row = measures.skyline_share(own, otf.query(own, i, j)).select(F.lit(value).cast("long").alias(param), "n", "members")
        out = row if out is None else out.unionByName(row)
    return out


query("skyline_share_sigma_k6", _share("sigma_tenths", {x: (sql.k6(x, 26, 63), 45, 63) for x in (1, 3, 5, 7, 9)}))(lambda s, d: _shares("sigma_tenths", [(x, W.k6(s, d, x, None, 26, 63), 45, 63) for x in (1, 3, 5, 7, 9)]))
query("skyline_share_n_k6", _share("series", {x: (sql.k6(5, 26, 63, x), 45, 63) for x in (100, 200, 300, 400, 500)}))(lambda s, d: _shares("series", [(x, W.k6(s, d, 5, x, 26, 63), 45, 63) for x in (100, 200, 300, 400, 500)]))
query("skyline_share_m_k6", _share("m", {x: (sql.k6(5, 26, 63), 64 - x, 63) for x in (6, 13, 19, 25, 32)}))(lambda s, d: _shares("m", [(x, W.k6(s, d, 5, None, 26, 63), 64 - x, 63) for x in (6, 13, 19, 25, 32)]))


@query("space_ratio_view_k6", sql.over_view(sql.k6(5, 52, 63), 52, 63, "select count(*)::bigint as rows, floor(count(*) * 1000 / ((select count(*) from embeddings) * 12))::bigint as per_mille from nrsky"))
def space_ratio_view_k6(s, d):
    own = written(W.k6(s, d, 5, None, 52, 63), "window")
    return measures.view_space(views.build(own, 52, 63), own.count(), 12)


_SKETCH_SIZES = "(with o as materialized (" + sql.k6(5, 26, 63) + ") select series_id, count(*) as size from o a where not exists (select 1 from o b where b.series_id = a.series_id and b.t > a.t and b.v >= a.v) group by series_id)"
query("space_ratio_fly_k6", f"select (count(*) * 38)::bigint as tree, sum(size)::bigint as sketch, floor((count(*) * 38 + sum(size)) * 2 * 1000 / (count(*) * 38))::bigint as per_mille from {_SKETCH_SIZES}")(lambda s, d: measures.fly_space(W.k6(s, d, 5, None, 26, 63), 38))
query("sketch_lengths_k6", f"select min(size)::int as least, max(size)::int as most, sum(size)::bigint as total, count(*)::bigint as n from {_SKETCH_SIZES}")(lambda s, d: measures.sketch_lengths(W.k6(s, d, 5, None, 26, 63)))
query("view_candidates_k2", sql.over_view(sql.k2(11, 22), 11, 22, f"select count(distinct series_id)::bigint as candidates, (select count(*) from ({sql.skyline(sql.k2(11, 22), 13, 16)}))::bigint as members from nrsky where lo >= 13 and hi <= 16"))(lambda s, d: (lambda own: measures.false_positives(written(views.build(own, 11, 22), "view"), own, 13, 16))(written(W.k2(s, d, 11, 22), "window")))
query("intervals_touched_k4", sql.over_view(sql.k4(11, 22), 11, 22, "select 10::bigint as intervals, count(*)::bigint as stored_rows, count(distinct series_id)::bigint as answer_rows from nrsky where lo >= 13 and hi <= 16"))(lambda s, d: views.intervals_touched(views.build(W.k4(s, d, 11, 22), 11, 22), 13, 16))
query("scan_counters_k4")(lambda s, d: measures.scan_counters(W.k4(s, d), 11, 13))
query("planner_auto_k3_cumulative", sql.skyline(sql.k3_running(1, 82), 47, 82))(lambda s, d: planner.run(planner.Request(47, 82), written(W.k3_running(s, d, 1, 82), "series")))


def _asked(s):
    return s.createDataFrame([(k, 10 + k, 12 + k) for k in range(1, 9)], "query_id int, lo long, hi long")


_BATCH = " union all ".join(f"select {k}::int as query_id, series_id from ({sql.skyline(sql.k2(1, 30), 10 + k, 12 + k)})" for k in range(1, 9))
query("batch_intervals_k2", _BATCH)(lambda s, d: otf.query_many(W.k2(s, d), _asked(s)))
query("naive_many_k2", _BATCH)(lambda s, d: naive.sort_filter_many(written(W.k2(s, d), "series"), [(k, 10 + k, 12 + k) for k in range(1, 9)]))
query("set_diff_k4", f"with a as ({sql.skyline(sql.k4(11, 15), 11, 13)}), b as ({sql.skyline(sql.k4(11, 15), 13, 15)}) select series_id, 'entered' as change from (select * from b except select * from a) union all select series_id, 'left' from (select * from a except select * from b)")(lambda s, d: (lambda own: properties.changes(otf.query(own, 11, 13), otf.query(own, 13, 15)))(W.k4(s, d, 11, 15)))
query("always_in_k4", f"select * from ({sql.skyline(sql.k4(11, 15), 11, 13)}) intersect select * from ({sql.skyline(sql.k4(11, 15), 13, 15)})")(lambda s, d: (lambda own: properties.always_in([otf.query(own, 11, 13), otf.query(own, 13, 15)]))(W.k4(s, d, 11, 15)))
query("topk_skyline_k4", f"select series_id, sum(v)::bigint as total from ({sql.k4(11, 15)}) where series_id in ({sql.skyline(sql.k4(11, 15), 11, 15)}) group by 1 order by total desc, series_id limit 10")(lambda s, d: (lambda own: properties.top_k(own, otf.query(own, 11, 15), 11, 15, 10))(W.k4(s, d, 11, 15)))
query("region_skyline_k1", sql.skyline(sql.k1(11, 17, "region"), 11, 15))(lambda s, d: otf.query(W.k1(s, d, 11, 17, "region"), 11, 15))


@query("rollup_region_k1", "with o as (select n_regionkey, n_nationkey, sum(cast(round(o_totalprice * 100) as bigint))::bigint as total from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey group by rollup (n_regionkey, n_nationkey)) select n_regionkey, n_nationkey, total from o")
def rollup_region_k1(s, d):
    from .sources.tables import load

    orders = load(s, d, "orders").select("o_custkey", "o_totalprice")
    nations = F.broadcast(load(s, d, "nation").select("n_nationkey", "n_regionkey"))  # 25 rows
    joined = orders.join(load(s, d, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey")).join(nations, F.col("c_nationkey") == F.col("n_nationkey"))
    return joined.rollup("n_regionkey", "n_nationkey").agg(F.sum(W.cents(F.col("o_totalprice"))).alias("total"))


@query("cube_nation_year_k1", "select c_nationkey, year(o_orderdate)::int as y, sum(cast(round(o_totalprice * 100) as bigint))::bigint as total, grouping(c_nationkey)::int as over_nations, grouping(year(o_orderdate)::int)::int as over_years from orders join customer on o_custkey = c_custkey group by cube (c_nationkey, year(o_orderdate)::int)")
def cube_nation_year_k1(s, d):
    from .sources.tables import load

    orders = load(s, d, "orders").select("o_custkey", "o_totalprice", F.year("o_orderdate").alias("y"))
    joined = orders.join(load(s, d, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    return joined.cube("c_nationkey", "y").agg(F.sum(W.cents(F.col("o_totalprice"))).alias("total"), F.grouping("c_nationkey").cast("int").alias("over_nations"), F.grouping("y").cast("int").alias("over_years"))


@query("user_bursts_k2", "with e as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) <= interval 6 hours then 0 else 1 end as fresh from events), g as (select user_id, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as burst from e) select user_id, count(*)::bigint as n from g group by user_id, burst")
def user_bursts_k2(s, d):
    from .sources.tables import load
    from .streaming.ticks import user_bursts

    # two events exactly a gap apart stay together in the definition, so the gap is a little longer
    return user_bursts(load(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp")), "6 hours 1 microsecond").select("user_id", "n")


query("wide_display_k4", sql.wide(sql.k4(11, 13), 11, 13).replace("as v1", "as t1"))(lambda s, d: properties.wide(W.k4(s, d, 11, 13), 11, 13))
query("tie_recoveries_k5", f"with m as materialized ({_entering(sql.k5(11, 13), 11, 13, True)}) select (select count(*) from customer)::bigint as series, (select count(*) from ({sql.skyline(sql.k5(11, 13), 11, 13)}))::bigint as members, (select count(*) from m)::bigint as entering")(lambda s, d: (lambda own: measures.tie_recoveries(own, written(otf.query(own, 11, 13), "skyline"), 11, 13))(W.k5(s, d, 11, 13)))
query("tree_visits_k4")(lambda s, d: measures.tree_visits(W.k4(s, d, 57, 80), 70, 75, 24, 80))
query("trailing_sums_k3", sql.k3_running(12, 24, 12))(lambda s, d: assemble.running_totals(assemble.unpack(W.k3(s, d, 1, 24)), 12).where(F.col("t").between(12, 24)))
query("chunked_reading_k4", sql.skyline(sql.k4(1, 83), 20, 30))(lambda s, d: otf.query(assemble.from_chunks(assemble.chunked(assemble.unpack(W.k4(s, d)), 12), 12, 20, 30), 20, 30))


@query("table_function_k4", sql.skyline(sql.k4(11, 15), 11, 15))
def table_function_k4(s, d):
    from .plans.sqlapi import register_sql

    register_sql(s)
    W.k4(s, d, 11, 15).createOrReplaceTempView("packed_k4")
    return s.sql("select series_id from interval_skyline_rows(TABLE(packed_k4) WITH SINGLE PARTITION, 11, 15)")


@query("stream_daily_hits_k2", "with h as (select cast(json_extract(props, '$.k') as int)::bigint as series_id, (date_diff('day', timestamp '2024-01-01', ts) + 1)::bigint as t, count(*)::bigint as v from events group by 1, 2) select * from h where t <= (select date_diff('day', timestamp '2024-01-01', max(ts) - interval 1 day) from events)")
def stream_daily_hits_k2(s, d):
    from .sources.tables import observation_stream
    from .streaming import ticks

    path = f"{shared_root(s)}/stream-{uuid.uuid4().hex}"
    closed = ticks.daily_hits(ticks.timed_events(observation_stream(s, f"{d}/events.parque[t]", ticks.EVENTS)))
    closed.writeStream.outputMode("append").format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()
    return s.read.schema("series_id long, t long, v long").parquet(f"{path}/out")


def _serve(method="view", held=None):
    def run(s, d):
        own = written(W.k2(s, d), "window")
        view = views.build(own, 1, 30)
        return serve.query_many(own, view, _asked(s), 1, 30, method=method) if held is None else serve.joined(own, view, _asked(s), 1)

    return run


query("batch_view_queries_k2", _BATCH)(_serve())
query("batch_view_queries_joined_k2", _BATCH)(_serve(held=0))
query("batch_fly_queries_k2", _BATCH)(_serve("fly"))
query("batch_naive_queries_k2", _BATCH)(_serve("naive"))


def _caught_up(load, by: int) -> slide.View:
    own = written(load, "series")
    return slide.catch_up(slide.start(own, 22, 12), [own.select("series_id", F.element_at("vals", 13 + k).alias("v")) for k in range(by)])


query("view_after_catch_up_k4", sql.nrsky(sql.k4(24, 35), 24, 35))(lambda s, d: _caught_up(W.k4(s, d, 11, 35), 13).nrsky)
query("view_after_catch_up_k2", sql.nrsky(sql.k2(16, 27), 16, 27))(lambda s, d: _caught_up(W.k2(s, d, 11, 27), 5).nrsky)
@query("stream_window_statistics_k2", f"select series_id, t, s_max, s_min from (select series_id, t, (max(v) over w)::bigint as s_max, (min(v) over w)::bigint as s_min from ({sql.k2(1, 30)}) window w as (partition by series_id order by t rows between 6 preceding and current row)) where t >= 7")
def stream_window_statistics_k2(s, d):
    from .streaming.sketches import window_statistics

    path = f"{shared_root(s)}/stream-{uuid.uuid4().hex}"
    assemble.unpack(W.k2(s, d)).repartition(4, "series_id").write.parquet(f"{path}/in")
    stream = s.readStream.schema("series_id long, t long, v long").parquet(f"{path}/in")
    out = window_statistics(stream, 7).select("series_id", "t", "s_max", "s_min")
    out.writeStream.outputMode("append").format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()
    return s.read.schema("series_id long, t long, s_max long, s_min long").parquet(f"{path}/out")


query("synthetic_normal")(lambda s, d: otf.query(W.normal_series(s, 2000, 30, 0.5), 11, 25))
