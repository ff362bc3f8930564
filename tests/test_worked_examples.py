"""The five worked series, and what must hold of any answer."""

import itertools

import numpy as np
import pytest

from ivskyline.functions import kernels, maxsketch
from ivskyline.model import BaseWindow, Interval, TimeGrid
from ivskyline.operators import assemble, dnc, exact, merge, naive, orderlist, otf, properties, slide, views
from ivskyline.plans import planner
from ivskyline.sources import workloads as W
from pyspark.sql import functions as F


def ids(df):
    return sorted(r.series_id for r in df.collect())


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(scope="module")
def five(spark):
    return W.k8(spark).cache()


def test_query_on_the_first_three(five):
    own = assemble.cut(five, 1, 3)
    stats = {r.series_id: (r.s_max, r.s_min) for r in otf.bounded(own, 2, 3).collect()}
    assert stats == {1: (4, 2), 2: (5, 1), 3: (5, 2), 4: (3, 1), 5: (4, 4)}
    assert otf.threshold(otf.bounded(own, 2, 3)).first().tau == 4
    assert ids(otf.candidates(own, 2, 3)) == [1, 2, 3, 5]
    assert ids(otf.query(own, 2, 3)) == [2, 3, 5]


def test_sketch_before_and_after_a_slide(spark, five):
    own = assemble.cut(five, 1, 3).where("series_id = 1")
    before = own.select(maxsketch.of_packed(F.col("vals"), F.col("lo")).alias("p"))
    assert [tuple(x) for x in before.first().p] == [(1, 4), (2, 3), (3, 2)]
    after = before.select(maxsketch.push(F.col("p"), F.lit(4), F.lit(5).cast("long"), F.lit(2)).alias("p"))
    assert [tuple(x) for x in after.first().p] == [(4, 5)]
    built = maxsketch.build(assemble.unpack(own)).first().pairs
    assert [tuple(x) for x in built] == [(1, 4), (2, 3), (3, 2)]


def test_view_of_two_to_four(five):
    v = views.build(five, 2, 4)
    assert rows(v.select("lo", "hi", "series_id")) == [(2, 2, 2), (2, 3, 5), (3, 3, 3), (3, 4, 4), (4, 4, 1), (4, 4, 2)]
    assert ids(views.query(v, five, 3, 4)) == [1, 3, 4]
    assert {r.series_id: (r.lo, r.hi) for r in views.most_recent(v).collect()}[2] == (4, 4)


def test_skyline_of_three_to_five(five):
    # series 5 is (4,1,3) there and loses to series 3, which is (5,3,4)
    assert ids(otf.query(five, 3, 5)) == [1, 3, 4]
    assert ids(otf.query(five, 5, 5)) == [1, 2]


def test_a_tie_at_the_newest_timestamp_brings_a_series_back(five):
    sky = otf.query(assemble.cut(five, 3, 5), 3, 5)
    assert ids(slide.path_candidates(five, sky, 3, 5)) == [1, 2, 3, 4]


def test_skylist_ending_at_three(five):
    assert rows(dnc.skylist(five, 1, 3)) == [(3, 0, 3), (3, 1, 2), (3, 1, 5), (3, 2, 1)]


def test_whole_view(five):
    want = [(1, 1, 2), (1, 3, 1), (2, 2, 2), (2, 3, 5), (3, 3, 3), (3, 4, 4), (4, 4, 1), (4, 4, 2), (5, 5, 1), (5, 5, 2)]
    assert rows(views.build(five, 1, 5).select("lo", "hi", "series_id")) == want
    assert rows(exact.exact_nrsky(five, 1, 5)) == want


def test_three_regions(spark):
    p = spark.createDataFrame([(1, 1, [1, 1, 9, 1]), (2, 1, [5, 5, 5, 5]), (3, 1, [4, 4, 4, 4])], "series_id long, lo long, vals array<bigint>")
    assert ids(otf.query(p, 1, 4)) == [1, 2]


def test_best_on_no_subset_and_yet_in_the_skyline(spark):
    p = spark.createDataFrame([(1, 1, [3, 0]), (2, 1, [0, 3]), (3, 1, [1, 1])], "series_id long, lo long, vals array<bigint>")
    assert ids(otf.query(p, 1, 2)) == [1, 2, 3]
    assert 3 not in ids(properties.subset_average_winners(p, properties.subsets(1, 2)))


@pytest.mark.parametrize("vals", [[[1, 1], [1, 1]], [[0, 0], [0, 0], [0, 1]], [[2], [2], [1]]])
def test_equal_series_stand_or_fall_together(spark, vals):
    p = spark.createDataFrame([(k, 1, v) for k, v in enumerate(vals)], "series_id long, lo long, vals array<bigint>")
    m = len(vals[0])
    assert ids(otf.query(p, 1, m)) == ids(exact.antijoin_skyline(p, 1, m)) == ids(naive.sort_filter_skyline(p, 1, m))


def test_methods_agree_on_ties_negatives_and_partitions(spark):
    rng = np.random.default_rng(4)
    for n, m, top in ((1, 1, 2), (60, 4, 2), (200, 5, 3)):
        v = rng.integers(-top, top, (n, m))
        p = spark.createDataFrame([(k, 1, x.tolist()) for k, x in enumerate(v)], "series_id long, lo long, vals array<bigint>").repartition(3)
        want = kernels.sort_filter(v[:, : max(1, m - 1)]).tolist()
        j = max(1, m - 1)
        assert ids(otf.query(p, 1, j)) == want
        assert ids(otf.query(p, 1, j, bound="interval", merge="triangle")) == want
        assert ids(naive.sort_filter_skyline(p, 1, j, "triangle")) == want
        assert ids(merge.global_skyline(merge.pivots(assemble.cut(p, 1, j).select("series_id", "vals"), 2))) == want
        view = views.build(p, 1, m)
        assert ids(views.query(view, p, 1, j)) == ids(views.query(view, p, 1, j, "all")) == want
        assert views.bound_breaches(view, m).count() == 0
        assert rows(dnc.path_levels_distributed(p, 1, [j, m], 3)) == rows(dnc.path_levels(p, 1, sorted({j, m})))


def test_decimals_and_doubles(spark):
    p = spark.sql("select * from values (1L, 1L, array(1.5D, 2.0D)), (2L, 1L, array(1.5D, 1.0D)) t(series_id, lo, vals)")
    assert ids(otf.query(p, 1, 2)) == [1]
    q = p.select("series_id", "lo", F.col("vals").cast("array<decimal(20,2)>").alias("vals"))
    assert ids(naive.sort_filter_skyline(q, 1, 2)) == [1]


def test_slides_beyond_the_window_equal_a_rebuild(spark):
    rng = np.random.default_rng(7)
    w, total = 3, 8
    v = rng.integers(0, 3, (12, total))
    p = spark.createDataFrame([(k, 1, x.tolist()) for k, x in enumerate(v)], "series_id long, lo long, vals array<bigint>")
    view = slide.start(p, w, w)
    fly = otf.OnTheFlyIndex.build(p, w, w)
    for t in range(w + 1, total + 1):
        new = spark.createDataFrame([(k, int(x)) for k, x in enumerate(v[:, t - 1])], "series_id long, v long")
        view, fly = slide.advance(view, new), fly.slide(new)
    lo = total - w + 1
    assert rows(view.nrsky.select("lo", "hi", "series_id")) == rows(views.build(assemble.cut(p, lo, total), lo, total).select("lo", "hi", "series_id"))
    assert ids(view.sky) == ids(otf.query(p, lo, total)) == ids(fly.query(lo, total))
    assert ids(view.query(lo, total - 1)) == ids(exact.antijoin_skyline(p, lo, total - 1))
    outside = set(range(12)) - set(ids(view.sky))
    for r in view.witness.collect():
        q, s = v[r.witness_id, lo - 1 :], v[r.series_id, lo - 1 :]
        assert (q >= s).all() and q[r.last_strict_t - lo] > s[r.last_strict_t - lo]
        outside.discard(r.series_id)
    assert not outside
    with pytest.raises(ValueError):
        view.query(1, 2)


def test_sorted_list_moves_only_what_changed(spark, five):
    before, after = otf.maxima_of(assemble.cut(five, 1, 3)), otf.maxima_of(assemble.cut(five, 2, 4))
    assert rows(orderlist.moved(before, after)) == [(1, 4, 5), (4, 3, 4)]


def test_intervals_windows_and_grids(spark):
    assert Interval(1, 3).contains(Interval(2, 3)) and len(Interval(2, 5)) == 4
    with pytest.raises(ValueError):
        Interval(3, 2)
    w = BaseWindow(5, 3)
    assert w.lo == 3 and w.slide().interval == Interval(4, 6)
    with pytest.raises(ValueError):
        w.check(2, 4)
    day = spark.sql("select timestamp_ntz'2024-01-09 13:00:00' as ts")
    got = [day.select(TimeGrid("2024-01-01", u).ordinal(F.col("ts"))).first()[0] for u in ("hour", "day", "week", "month", "year")]
    assert got == [8 * 24 + 14, 9, 2, 1, 1]


def test_gaps_and_bad_values(spark):
    obs = spark.createDataFrame([(1, 1, 5), (1, 3, 7), (2, 2, 4)], "series_id long, t long, v long")
    got = lambda policy: {r.series_id: r.vals for r in assemble.pack(obs, 1, 3, policy=policy).collect()}
    assert got("fill_zero") == {1: [5, 0, 7], 2: [0, 4, 0]}
    assert got("carry_forward") == {1: [5, 5, 7], 2: [4, 4, 4]}
    with pytest.raises(Exception, match="missing value"):
        got("reject")
    bad = spark.createDataFrame([(1, 1, float("nan"))], "series_id long, t long, v double")
    with pytest.raises(Exception, match="NaN"):
        assemble.pack(bad, 1, 1).collect()
    assert {r.series_id: r.vals for r in assemble.pack(obs, 1, 3, prefer="min").collect()}[1] == [-5, 0, -7]


def test_planner(spark, five):
    assert planner.choose(planner.Estimate(100, 0.05, True)) == "otf"
    assert planner.choose(planner.Estimate(100, 0.9, True)) == "view"
    assert planner.choose(planner.Estimate(100, 0.9, False)) == "naive"
    index = planner.SkylineIndex.build(five, 3, 3)
    assert [ids(index.query(2, 3, m)) for m in ("view", "otf", "naive")] == [[2, 3, 5]] * 3


def test_invariance_and_containment(spark, five):
    scaled = five.select("series_id", "lo", F.transform("vals", lambda x: x * 10).alias("vals"))
    for i, j in itertools.combinations(range(1, 6), 2):
        assert ids(otf.query(scaled, i, j)) == ids(otf.query(five, i, j))
        break
    v = views.build(five, 1, 5)
    for i, j in ((1, 5), (2, 4)):
        assert set(ids(otf.query(five, i, j))) <= set(ids(views.candidates(v, i, j)))


def test_generated_series_are_the_same_however_dealt(spark):
    a, b = W.normal_series(spark, 400, 30, 0.5), W.normal_series(spark, 400, 30, 0.5).repartition(7)
    x = np.array([r.vals for r in a.orderBy("series_id").collect()])
    assert (x == np.array([r.vals for r in b.orderBy("series_id").collect()])).all()
    assert abs(x.mean()) < 2e5 and abs((x - x.mean(axis=1, keepdims=True)).std() / 1e6 - 0.5) < 0.02
    assert abs(x.mean(axis=1).std() / 1e6 - 1.0) < 0.15
