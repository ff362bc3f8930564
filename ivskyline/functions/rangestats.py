"""Least and greatest values of series over intervals, as expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .dominance import piece


def window_max(vals: Column) -> Column:
    return F.array_max(vals)


def interval_min(vals: Column, lo: Column, i: int, j: int) -> Column:
    """By a scan of the slice."""
    return F.array_min(piece(vals, lo, i, j))


def interval_max(vals: Column, lo: Column, i: int, j: int) -> Column:
    return F.array_max(piece(vals, lo, i, j))


def block_minima(vals: Column, w: int) -> Column:
    """One array for each power of two up to w: element p of row k is the least of the 2**k values from p on."""
    rows, row, size = [vals], vals, 1
    while size * 2 <= w:
        n = w - size * 2 + 1
        row = F.zip_with(F.slice(row, 1, n), F.slice(row, size + 1, n), lambda a, b: F.least(a, b))
        rows.append(row)
        size *= 2
    return F.array(*rows)


def block_min(blocks: Column, lo: Column, i: int, j: int) -> Column:
    """The least value of [i:j] from two rows that overlap."""
    k = (j - i + 1).bit_length() - 1
    row = F.element_at(blocks, k + 1)
    first = (F.lit(i) - lo + 1).cast("int")
    last = (F.lit(j - (1 << k) + 1) - lo + 1).cast("int")
    return F.least(F.element_at(row, first), F.element_at(row, last))


def with_blocks(packed: DataFrame, w: int) -> DataFrame:
    """(series_id, lo, s_max, blocks): the statistics that a query needs ahead of the values."""
    return packed.select("series_id", "lo", F.array_max("vals").alias("s_max"), block_minima(F.col("vals"), w).alias("blocks"))
