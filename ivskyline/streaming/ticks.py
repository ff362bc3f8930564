"""Events to closed timestamps to slides.

A tumbling window counts or sums events for each entity; a window is closed once the watermark has passed its end. Closed days go, in order, through the slide. Days
without any event slide too: the calendar drives the window, not the data. State lies in tables in the shared folder, under an epoch; a batch that is played
again is recognised by its number and left alone.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..operators import slide
from ..store import shared_root
from . import epochs

EVENTS = "event_id bigint, user_id bigint, ts timestamp_ntz, event_type string, value double, props string"


def timed_events(events: DataFrame, lateness: str = "1 day", dedup: bool = True) -> DataFrame:
    """Events with a TIMESTAMP event time under a watermark (a TIMESTAMP_NTZ cannot carry one), each id once."""
    out = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness)
    return out.dropDuplicatesWithinWatermark(["event_id"]) if dedup else out


def daily_hits(events: DataFrame, origin: str = "2024-01-01") -> DataFrame:
    """(series_id, t, v): hits of each page a day, emitted when the day is closed."""
    page = F.get_json_object("props", "$.k").cast("long")
    counted = events.withColumn("series_id", page).where("series_id is not null").groupBy(F.window("ts", "1 day"), "series_id").agg(F.count("*").alias("v"))
    return counted.select("series_id", (F.datediff(F.col("window.start"), F.lit(origin)) + 1).cast("long").alias("t"), "v")


def user_bursts(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """(user_id, start, end, n): sessions of a user's events."""
    return events.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n")


class ViewTicker:
    """Feeds closed days to a view. The set of series is fixed: those of `entities`, silent ones with 0.

    With state_dir the view is saved after every batch, and a new ticker takes it up from there; a batch that it has seen is left alone.
    """

    def __init__(self, spark: SparkSession, entities: DataFrame, w: int, on_slide: Callable[[slide.View], None] | None = None, state_dir: str | None = None):
        self.spark, self.entities, self.w, self.on_slide = spark, entities.select("series_id").distinct(), w, on_slide
        self.view: slide.View | None = None
        self.pending: dict[int, DataFrame] = {}
        self.epoch = -1
        self.t = 0
        self.state_dir = state_dir
        if state_dir and (saved := epochs.load(spark, state_dir)):
            self.epoch, self.view = saved
            self.t = self.view.window.t_c

    def values(self, day: DataFrame | None) -> DataFrame:
        if day is None:
            return self.entities.select("series_id", F.lit(0).cast("long").alias("v"))
        return self.entities.join(day.groupBy("series_id").agg(F.sum("v").alias("v")), "series_id", "left").select("series_id", F.coalesce("v", F.lit(0)).cast("long").alias("v"))

    def on_batch(self, closed: DataFrame, batch: int) -> None:
        """For foreachBatch: slides once for every day up to the last one closed."""
        if batch <= self.epoch:
            return
        path = f"{shared_root(self.spark)}/closed-{id(self)}-{batch}"
        closed.write.mode("overwrite").parquet(path)
        rows = self.spark.read.schema(closed.schema).parquet(path)
        last = rows.agg(F.max("t")).first()[0]
        if last is not None:
            for t in range(self.t + 1, last + 1):
                self.tick(t, rows.where(F.col("t") == t))
        self.epoch = batch
        if self.state_dir and self.view is not None:
            epochs.save(self.view, self.state_dir, batch)

    def tick(self, t: int, day: DataFrame | None) -> None:
        new = self.values(day)
        self.t = t
        if self.view is not None:
            self.view = slide.advance(self.view, new)
            if self.on_slide:
                self.on_slide(self.view)
            return
        self.pending[t] = new
        if len(self.pending) == self.w:
            obs = None
            for k, v in self.pending.items():
                one = v.select("series_id", F.lit(k).cast("long").alias("t"), "v")
                obs = one if obs is None else obs.unionByName(one)
            from ..operators.assemble import pack

            self.view = slide.start(pack(obs, t - self.w + 1, t, self.entities), t, self.w)
            self.pending = {}


def start(closed: DataFrame, ticker: ViewTicker, checkpoint: str, available_now: bool = True) -> StreamingQuery:
    writer = closed.writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(ticker.on_batch)
    return (writer.trigger(availableNow=True) if available_now else writer).start()
