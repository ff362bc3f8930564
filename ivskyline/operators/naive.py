"""The baseline: a skyline from scratch for every query, by sort-filter, with nothing kept between queries."""

from __future__ import annotations

from pyspark.sql import DataFrame

from .assemble import cut
from .merge import global_skyline


def sort_filter_skyline(packed: DataFrame, i: int, j: int, how: str = "auto") -> DataFrame:
    """(series_id) of the skyline on [i:j]."""
    return global_skyline(cut(packed, i, j), how)


def sort_filter_many(packed: DataFrame, queries: list[tuple[int, int, int]], how: str = "auto") -> DataFrame:
    """(query_id, series_id) for queries (query_id, i, j), one after the other: nothing is shared."""
    from pyspark.sql import functions as F

    out = None
    for q, i, j in queries:
        one = sort_filter_skyline(packed, i, j, how).select(F.lit(q).alias("query_id"), "series_id")
        out = one if out is None else out.unionByName(one)
    return out
