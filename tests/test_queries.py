"""Registered queries against their SQL, plans, and streams."""

import contextlib
import io
import pathlib
import re

import duckdb
import pandas as pd
import pytest

import __spark_entry__ as entry
from ivskyline.operators import otf, slide, views
from ivskyline.sources import workloads as W
from ivskyline.sources.tables import TABLES
from ivskyline.streaming import ticks
from pyspark.sql import functions as F

SOME = ["otf_k4", "otf_k1", "naive_sfs_k5", "view_query_k2", "nrsky_k1", "path_levels_distributed_k4", "max_sketch_slid_k4", "interval_min_wraparound_k4", "batch_intervals_k2", "stream_daily_hits_k2", "skyline_share_sigma_k6", "view_after_slide_k4", "batch_view_queries_k2", "batch_view_queries_joined_k2", "view_after_catch_up_k2", "stream_window_statistics_k2", "user_bursts_k2", "tie_recoveries_k5"]


def same(a: pd.DataFrame, b: pd.DataFrame) -> bool:
    def form(x):
        x = x[sorted(x.columns)].map(lambda v: "null" if pd.isna(v) else str(v))
        return x.sort_values(list(x.columns)).reset_index(drop=True)

    return sorted(a.columns) == sorted(b.columns) and form(a).equals(form(b))


@pytest.mark.parametrize("name", SOME)
def test_query_is_its_definition(spark, sf, name):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    assert same(entry.queries()[name](spark, sf).toPandas(), c.sql(entry.oracle_sql()[name]).df())


def plan(df) -> str:
    out = io.StringIO()
    with contextlib.redirect_stdout(out):
        df.explain("formatted")
    return out.getvalue()


def test_plans(spark, sf, tmp_path):
    p = plan(otf.candidates(W.k4(spark, sf), 11, 13))
    assert "BroadcastNestedLoopJoin" not in p and "CartesianProduct" not in p and "Subquery" in p
    assert "PushedFilters" in p or "ReadSchema" in p
    assert "l_comment" not in p
    views.build(W.k8(spark), 1, 5).write.partitionBy("lo").parquet(f"{tmp_path}/v")
    q = plan(views.candidates(spark.read.parquet(f"{tmp_path}/v"), 2, 4))
    assert "PartitionFilters: [isnotnull(lo" in q and "PushedFilters: [IsNotNull(hi), LessThanOrEqual(hi,4)]" in q


def test_bucketed_slide_joins_without_an_exchange(spark, sf):
    own = W.k4(spark, sf, 11, 22)
    with contextlib.suppress(Exception):
        spark.sql("drop table if exists slide_a")
        spark.sql("drop table if exists slide_b")
    from ivskyline.sources.tables import write_bucketed

    write_bucketed(own, "slide_a", 4)
    write_bucketed(own.select("series_id", F.element_at("vals", 1).alias("v")), "slide_b", 4)
    joined = spark.table("slide_a").hint("merge").join(spark.table("slide_b"), "series_id")
    try:
        assert "Exchange" not in plan(joined)
    finally:
        spark.sql("drop table slide_a")
        spark.sql("drop table slide_b")


def test_days_replayed_as_a_stream_give_the_batch_view(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet").where("ts < timestamp_ntz'2024-01-09'")
    pages = events.select(F.get_json_object("props", "$.k").cast("long").alias("series_id")).distinct()
    for day in range(1, 9):
        events.where(F.dayofmonth("ts") == day).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(ticks.EVENTS).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    ticker = ticks.ViewTicker(spark, pages, 3)
    ticks.start(ticks.daily_hits(ticks.timed_events(stream)), ticker, f"{tmp_path}/state").awaitTermination()
    t = ticker.view.window.t_c
    assert t >= 5
    own = W.k2(spark, sf, t - 2, t).join(pages, "series_id", "right").select("series_id", F.lit(t - 2).cast("long").alias("lo"), F.coalesce("vals", F.array_repeat(F.lit(0).cast("long"), 3)).alias("vals"))
    want = views.build(own, t - 2, t).select("lo", "hi", "series_id")
    assert sorted(map(tuple, ticker.view.nrsky.select("lo", "hi", "series_id").collect())) == sorted(map(tuple, want.collect()))
    before = ticker.view
    ticker.on_batch(spark.createDataFrame([(1, t + 1, 5)], "series_id long, t long, v long"), 0)  # a batch played again
    assert ticker.view is before


def test_a_new_ticker_takes_up_the_saved_view(spark, tmp_path):
    pages = spark.createDataFrame([(1,), (2,), (3,)], "series_id long")
    day = lambda t: spark.createDataFrame([(s, t, (s * t) % 4) for s in (1, 2, 3)], "series_id long, t long, v long")
    one = ticks.ViewTicker(spark, pages, 3, state_dir=f"{tmp_path}/s")
    whole = ticks.ViewTicker(spark, pages, 3)
    for b, t in enumerate((3, 4)):
        rows = day(t) if b else day(1).union(day(2)).union(day(3))
        one.on_batch(rows, b)
        whole.on_batch(rows, b)
    two = ticks.ViewTicker(spark, pages, 3, state_dir=f"{tmp_path}/s")
    assert two.epoch == 1 and two.view.window == one.view.window
    two.on_batch(day(4), 1)  # seen
    for ticker in (two, whole):
        ticker.on_batch(day(6), 2)  # nothing happened on day 5
    got = [sorted(map(tuple, x.view.nrsky.select("lo", "hi", "series_id").collect())) for x in (two, whole)]
    assert got[0] == got[1] and two.view.window.t_c == 6


def test_entry_and_registry(spark):
    assert entry.entry(spark).columns == ["series_id"]
    missing = set(entry.oracle_sql()) - set(entry.queries())
    assert not missing


def test_nothing_outside_imports_the_text_operators():
    root = pathlib.Path(entry.__file__).parent
    for f in (root / "ivskyline").rglob("*.py"):
        if "llm" not in f.parts:
            assert "llm" not in f.read_text().replace("nothing", ""), f


def test_first_step_counts(spark, sf):
    counters: dict = {}
    own = W.k4(spark, sf, 11, 23)
    view = slide.start(own, 22, 12)
    slide.advance(view, own.select("series_id", F.element_at("vals", 13).alias("v")), counters=counters)
    assert set(counters) == {"members", "broken", "entering", "fresh"}


@pytest.mark.parametrize("method", ["view", "fly", "naive"])
def test_the_method_asked_for_runs_at_every_size(spark, sf, method, monkeypatch):
    from ivskyline.operators import naive, otf, serve

    called = []
    for module, name, label in ((otf, "query_many", "fly"), (naive, "sort_filter_many", "naive"), (serve, "joined", "view")):
        monkeypatch.setattr(module, name, lambda *a, f=getattr(module, name), label=label: called.append(label) or f(*a))
    packed = W.k2(spark, sf, 11, 16)
    view = views.build(packed, 11, 16)
    queries = spark.createDataFrame([(1, 11, 13), (2, 12, 16)], "query_id int, lo long, hi long")
    small = sorted(map(tuple, serve.query_many(packed, view, queries, 11, 16, method=method).collect()))
    assert not called
    assert sorted(map(tuple, serve.query_many(packed, view, queries, 11, 16, held=0, method=method).collect())) == small and called == [method]


@pytest.mark.parametrize("kernel", ["shared", "reduced", "pairwise", "separate"])
def test_blocks_of_a_path_give_what_one_task_gives(spark, sf, kernel):
    from ivskyline.operators import dnc

    packed = W.k5(spark, sf, 11, 14).cache()
    whole = sorted(map(tuple, dnc.path_levels(packed, 11, [13, 14], kernel).collect()))
    for group in (20, 100):  # the blocks' members meet by pairs, or in one task
        assert sorted(map(tuple, dnc.path_levels(packed, 11, [13, 14], kernel, group=group).collect())) == whole


def test_slices_of_few_bytes_give_what_one_gives(spark, sf):
    from ivskyline.operators import otf, slide

    packed = W.k4(spark, sf, 11, 15).cache()
    sky = otf.query(packed, 11, 15).cache()
    one = sorted(map(tuple, slide.witnesses(packed, sky, 11, 15).collect()))
    assert sorted(map(tuple, slide.witnesses(packed, sky, 11, 15, size=100).collect())) == one


@pytest.mark.parametrize("name", ["nrsky_five", "skylist_five"])
def test_the_five_series_come_from_a_table(spark, sf, name):
    df = entry.queries()[name](spark, sf)
    assert any(f.endswith("/events.parquet") for f in df.inputFiles())
    c = duckdb.connect()
    c.sql(f"create view events as select * from '{sf}/events.parquet'")
    assert same(df.toPandas(), c.sql(entry.oracle_sql()[name]).df())


def test_blocks_that_meet_follow_from_how_many_series_are_left(spark, sf):
    from ivskyline.operators import dnc

    packed = W.k5(spark, sf, 11, 14).cache()
    whole = sorted(map(tuple, dnc.path_levels(packed, 11, [13, 14], "shared").collect()))
    for meet, blocks in ((20, None), (dnc.MEET, "0")):
        df = dnc.path_levels_distributed(packed, 11, [13, 14], 50, "shared", group=3, meet=meet)
        assert sorted(map(tuple, df.collect())) == whole
        if blocks:  # 50 blocks of three series before; now all that are left meet in one
            assert set(re.findall(r"sequence\(0, (\d+)", df._jdf.queryExecution().analyzed().toString())) == {blocks}
    decimals = packed.withColumn("vals", F.expr("transform(vals, x -> cast(x as decimal(20,0)))"))
    assert sorted(map(tuple, dnc.path_levels_distributed(decimals, 11, [13, 14], 50, "shared", group=3, meet=20).collect())) == whole
