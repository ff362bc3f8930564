"""Which method answers a query."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import naive, otf, slide, views


@dataclass(frozen=True)
class Request:
    i: int
    j: int
    method: str = "auto"  # auto, otf, view, naive
    bound: str = "window"
    merge: str = "auto"


@dataclass(frozen=True)
class Estimate:
    n: int
    surviving: float  # share of series that the threshold leaves
    has_view: bool


def estimate(packed: DataFrame, i: int, j: int, has_view: bool, sample: float = 1.0) -> Estimate:
    """Two aggregates over the statistics alone; a sample only steers the choice, never the answer."""
    rows = packed if sample >= 1 else packed.sample(sample, seed=1)
    r = otf.early_stop_report(rows, i, j).first()
    return Estimate(r.n, (r.survivors / r.n) if r.n else 0.0, has_view)


def choose(e: Estimate) -> str:
    """The bounds alone settle a set that they cut to a tenth; otherwise a view pays if there is one; else from scratch."""
    if e.surviving <= 0.1:
        return "otf"
    return "view" if e.has_view else "naive"


def run(request: Request, packed: DataFrame, view: slide.View | None = None) -> DataFrame:
    method = request.method
    if method == "auto":
        method = choose(estimate(packed, request.i, request.j, view is not None))
    if method == "view":
        if view is None:
            raise ValueError("no view")
        return view.query(request.i, request.j)
    if method == "otf":
        return otf.query(packed, request.i, request.j, request.bound, request.merge)
    return naive.sort_filter_skyline(packed, request.i, request.j, request.merge)


class SkylineIndex:
    """One structure that answers any interval within the base window and slides with it: both methods side by side."""

    def __init__(self, fly: otf.OnTheFlyIndex, view: slide.View):
        self.fly, self.view = fly, view

    @classmethod
    def build(cls, packed: DataFrame, t_c: int, w: int) -> SkylineIndex:
        return cls(otf.OnTheFlyIndex.build(packed, t_c, w), slide.start(packed, t_c, w))

    def query(self, i: int, j: int, method: str = "view") -> DataFrame:
        self.view.window.check(i, j)
        if method == "view":
            return self.view.query(i, j)
        return self.fly.query(i, j) if method == "otf" else naive.sort_filter_skyline(self.fly.packed, i, j)

    def slide(self, new: DataFrame) -> SkylineIndex:
        return SkylineIndex(self.fly.slide(new), slide.advance(self.view, new))


def stored_bytes(view: slide.View) -> DataFrame:
    return view.nrsky.agg(F.count("*").alias("rows"))


def view_rows_by_length(view: slide.View) -> DataFrame:
    return view.nrsky.groupBy((F.col("hi") - F.col("lo") + 1).alias("length")).agg(F.count("*").alias("rows"))


__all__ = ["Estimate", "Request", "SkylineIndex", "choose", "estimate", "run", "stored_bytes", "view_rows_by_length", "views"]
