"""Dominance as Column expressions over array slices."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def piece(vals: Column, lo: Column | int, i: int, j: int) -> Column:
    """The slice [i:j] of a packed series that begins at lo."""
    return F.slice(vals, F.lit(i) - lo + 1, F.lit(j - i + 1))


def dominates(a: Column, b: Column) -> Column:
    """a is at least b at every place and greater at one; both slices are of one length."""
    return F.forall(F.zip_with(a, b, lambda x, y: x >= y), lambda z: z) & (a != b)


def maxmin_dominates(least: Column, greatest: Column) -> Column:
    """A series whose least value on the interval exceeds another's greatest dominates it there."""
    return least > greatest
