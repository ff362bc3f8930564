"""Intervals, the base window, the time grid, and the shapes of frames.

A set of series is a frame (series_id, t, v) with one row for each series and timestamp, or packed: (series_id, lo, vals) with
vals[0] the value at timestamp lo. Larger values are better; all series of a set have a value at every timestamp.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class Interval:
    """Timestamps lo to hi, both included."""

    lo: int
    hi: int

    def __post_init__(self):
        if self.lo > self.hi:
            raise ValueError(f"interval [{self.lo}:{self.hi}] is empty")

    def __len__(self) -> int:
        return self.hi - self.lo + 1

    def contains(self, other: Interval) -> bool:
        return self.lo <= other.lo and other.hi <= self.hi

    def within(self, lo: Column, hi: Column) -> Column:
        """Whether the interval of two columns lies in this one."""
        return (lo >= self.lo) & (hi <= self.hi)


@dataclass(frozen=True)
class BaseWindow:
    """The latest w timestamps up to t_c; queries must lie within."""

    t_c: int
    w: int

    @property
    def lo(self) -> int:
        return self.t_c - self.w + 1

    @property
    def interval(self) -> Interval:
        return Interval(self.lo, self.t_c)

    def slide(self, by: int = 1) -> BaseWindow:
        return BaseWindow(self.t_c + by, self.w)

    def check(self, i: int, j: int) -> Interval:
        asked = Interval(i, j)
        if not self.interval.contains(asked):
            raise ValueError(f"[{i}:{j}] is not within the base window [{self.lo}:{self.t_c}]")
        return asked


@dataclass(frozen=True)
class TimeGrid:
    """Dates and times as positive ordinals: `origin` (ISO) begins timestamp 1; unit second to year, or a width in days."""

    origin: str
    unit: str = "day"
    width_days: int = 0

    def ordinal(self, ts: Column) -> Column:
        start = F.lit(self.origin).cast("timestamp_ntz")
        if self.width_days:
            return (F.floor(F.datediff(ts, start) / self.width_days) + 1).cast("long")
        if self.unit in ("year", "quarter", "month"):
            months = (F.year(ts) - F.year(start)) * 12 + F.month(ts) - F.month(start)
            return (F.floor(months / {"year": 12, "quarter": 3, "month": 1}[self.unit]) + 1).cast("long")
        if self.unit in ("day", "week"):
            return (F.floor(F.datediff(ts, start) / {"day": 1, "week": 7}[self.unit]) + 1).cast("long")
        seconds = F.unix_timestamp(ts.cast("timestamp")) - F.unix_timestamp(start.cast("timestamp"))
        return (F.floor(seconds / {"second": 1, "minute": 60, "hour": 3600}[self.unit]) + 1).cast("long")


NUMBERS = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.DoubleType, T.FloatType, T.DecimalType)


def check_observations(obs: DataFrame) -> DataFrame:
    """obs with (series_id, t, v) of accepted types; FLOAT becomes DOUBLE."""
    for name in ("series_id", "t", "v"):
        if name not in obs.columns:
            raise ValueError(f"observations need a column {name}")
    if not isinstance(obs.schema["v"].dataType, NUMBERS):
        raise TypeError(f"v is {obs.schema['v'].dataType.simpleString()}, not a number")
    if isinstance(obs.schema["v"].dataType, T.FloatType):
        obs = obs.withColumn("v", F.col("v").cast("double"))
    return obs.select("series_id", F.col("t").cast("long").alias("t"), "v")
