"""Radix priority search trees: range minima over a circular window of w places.

A point (x, y) has x = timestamp mod w and y its value. Every node holds the point of least y in its range of x; the ranges halve on the way down, and the points left go to
the halves. A tree is an array in heap layout: the children of node p are 2p+1 and 2p+2; x = -1 marks an empty node. All trees of a set
share one layout, so a batch of n trees is a pair of (n, nodes) matrices and every step below works on the whole batch.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

EMPTY = -1


def height(w: int) -> int:
    return max(0, (w - 1).bit_length())


def nodes(w: int) -> int:
    return (1 << (height(w) + 1)) - 1


def build(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(x, y) matrices of the trees of values (n, w), whose column c is the value at x = c."""
    n, w = values.shape
    size = 1 << height(w)
    xs, ys = np.full((n, nodes(w)), EMPTY, dtype=np.int32), np.zeros((n, nodes(w)), dtype=values.dtype)
    left = np.zeros((n, size), dtype=bool)  # points that no node holds yet
    left[:, :w] = True
    wide = np.zeros((n, size), dtype=values.dtype)
    wide[:, :w] = values
    rows = np.arange(n)
    top = np.iinfo(np.int64).max if values.dtype.kind in "iu" else np.inf
    width, first = size, 0
    while width:
        for p in range(size // width):
            a = p * width
            part = np.where(left[:, a : a + width], wide[:, a : a + width], top)
            at = part.argmin(axis=1)
            some = left[rows, a + at]
            # a value as large as the mark for "none": look for a point that is really there
            odd = ~some & left[:, a : a + width].any(axis=1)
            at = np.where(odd, left[:, a : a + width].argmax(axis=1), at)
            some |= odd
            xs[some, first + p] = (a + at)[some]
            ys[some, first + p] = wide[rows, a + at][some]
            left[rows[some], (a + at)[some]] = False
        first = 2 * first + 1
        width //= 2
    return xs, ys


def range_min(xs: np.ndarray, ys: np.ndarray, low: int, high: int, w: int, visited: np.ndarray | None = None) -> np.ndarray:
    """The least y with low <= x <= high of every tree. A node whose point is in range ends its branch, since all below it are larger."""
    n = len(xs)
    size = 1 << height(w)
    best, have = np.zeros(n, dtype=ys.dtype), np.zeros(n, dtype=bool)
    front = [(0, 0, size, np.ones(n, dtype=bool))]
    while front:
        p, a, width, active = front.pop()
        if a + width <= low or a > high or p >= xs.shape[1]:
            continue
        active = active & (xs[:, p] != EMPTY)
        if not active.any():
            continue
        if visited is not None:
            visited += active
        inside = active & (xs[:, p] >= low) & (xs[:, p] <= high)
        better = inside & (~have | (ys[:, p] < best))
        best[better] = ys[better, p]
        have |= inside
        on = active & ~inside
        if width > 1 and on.any():
            half = width // 2
            front += [(2 * p + 1, a, half, on), (2 * p + 2, a + half, half, on)]
    return best


def circular(i: int, j: int, w: int) -> list[tuple[int, int]]:
    """[i:j] as one range of x, or two where it wraps."""
    a, b = i % w, j % w
    if j - i + 1 > w:
        raise ValueError("the interval is longer than the window")
    return [(a, b)] if a <= b else [(a, w - 1), (0, b)]


def interval_min(xs: np.ndarray, ys: np.ndarray, i: int, j: int, w: int) -> np.ndarray:
    parts = [range_min(xs, ys, a, b, w) for a, b in circular(i, j, w)]
    return parts[0] if len(parts) == 1 else np.minimum(parts[0], parts[1])


def replace(xs: np.ndarray, ys: np.ndarray, x: int, y: np.ndarray, w: int) -> None:
    """Puts y in place of the value at x in every tree: the old point goes, its place is filled from below, the new one comes in. All trees take a level at a time."""
    n, size = xs.shape
    rows, levels = np.arange(n), height(w)
    # take out: go down towards x until its point is met, a range half as wide at each level
    at, start = np.zeros(n, dtype=np.int64), np.zeros(n, dtype=np.int64)
    for depth in range(levels + 1):
        on = xs[rows, at] != x
        if not on.any():
            break
        half = (1 << levels) >> (depth + 1)
        right = on & (x >= start + half)
        at = np.where(on, 2 * at + 1 + right, at)
        start += np.where(right, half, 0)
    # fill the place from below, the lower child first
    live = rows
    while len(live):
        p = at[live]
        left, right = 2 * p + 1, 2 * p + 2
        has = [(k < size) & (xs[live, np.minimum(k, size - 1)] != EMPTY) for k in (left, right)]
        yl, yr = (ys[live, np.minimum(k, size - 1)] for k in (left, right))
        use = np.where(has[0] & (~has[1] | (yl <= yr)), left, right)
        some = has[0] | has[1]
        xs[live[~some], p[~some]] = EMPTY
        live, p, use = live[some], p[some], use[some]
        xs[live, p], ys[live, p] = xs[live, use], ys[live, use]
        at[live] = use
    # put in: the lower point stays at each place, the other goes on towards its own x
    px, py = np.full(n, x, dtype=xs.dtype), np.asarray(y).astype(ys.dtype).copy()
    at, start, live = np.zeros(n, dtype=np.int64), np.zeros(n, dtype=np.int64), rows
    for depth in range(levels + 1):
        p = at[live]
        free = xs[live, p] == EMPTY
        swap = ~free & (py[live] < ys[live, p])
        down = live[swap]
        q = p[swap]
        px[down], xs[down, q] = xs[down, q], px[down]
        py[down], ys[down, q] = ys[down, q], py[down]
        done = live[free]
        xs[done, p[free]], ys[done, p[free]] = px[done], py[done]
        live = live[~free]
        if not len(live):
            break
        half = (1 << levels) >> (depth + 1)
        right = px[live] >= start[live] + half
        at[live] = 2 * at[live] + 1 + right
        start[live] += np.where(right, half, 0)


def circular_values(vals: np.ndarray, lo: int, w: int) -> np.ndarray:
    """Columns by x = t mod w, of values whose first column is timestamp lo."""
    return vals[:, (np.arange(w) - lo) % w]


def trees(packed: DataFrame, t_c: int, w: int) -> DataFrame:
    """(series_id, t_c, w, tree): packed must hold the w timestamps up to t_c."""
    kind = packed.schema["vals"].dataType.elementType.simpleString()
    from ..operators.merge import matrix

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            v = matrix(batch.column(1))
            xs, ys = build(circular_values(v, t_c - w + 1, w))
            flat = pa.StructArray.from_arrays([pa.array(xs.ravel()), pa.array(ys.ravel())], ["x", "y"])
            tree = pa.ListArray.from_arrays(pa.array(np.arange(0, xs.size + 1, xs.shape[1]), pa.int32()), flat)
            n = batch.num_rows
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.full(n, t_c), pa.int64()), pa.array(np.full(n, w), pa.int32()), tree], ["series_id", "t_c", "w", "tree"])

    own = packed.select("series_id", F.slice("vals", (F.lit(t_c - w + 1) - F.col("lo") + 1).cast("int"), w).alias("vals"))
    return own.mapInArrow(run, f"series_id {packed.schema['series_id'].dataType.simpleString()}, t_c long, w int, tree array<struct<x:int,y:{kind}>>")


def _matrices(tree) -> tuple[np.ndarray, np.ndarray]:
    flat = tree.flatten()
    n = len(tree)
    return flat.field("x").to_numpy(zero_copy_only=False).reshape(n, -1).copy(), flat.field("y").to_numpy(zero_copy_only=False).reshape(n, -1).copy()


def tree_min(indexed: DataFrame, i: int, j: int, w: int) -> DataFrame:
    """(series_id, s_min) on [i:j] from the trees."""

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                xs, ys = _matrices(batch.column(1))
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(interval_min(xs, ys, i, j, w))], ["series_id", "s_min"])

    kind = indexed.schema["tree"].dataType.elementType["y"].dataType.simpleString()
    return indexed.select("series_id", "tree").mapInArrow(run, f"series_id {indexed.schema['series_id'].dataType.simpleString()}, s_min {kind}")


def slid(indexed: DataFrame, new: DataFrame, t: int, w: int) -> DataFrame:
    """The trees with the value of timestamp t in the place of the one that left."""

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            xs, ys = _matrices(batch.column(1))
            replace(xs, ys, t % w, batch.column(2).to_numpy(zero_copy_only=False), w)
            flat = pa.StructArray.from_arrays([pa.array(xs.ravel()), pa.array(ys.ravel())], ["x", "y"])
            tree = pa.ListArray.from_arrays(pa.array(np.arange(0, xs.size + 1, xs.shape[1]), pa.int32()), flat)
            n = batch.num_rows
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.full(n, t), pa.int64()), pa.array(np.full(n, w), pa.int32()), tree], ["series_id", "t_c", "w", "tree"])

    joined = indexed.join(new.select("series_id", F.col("v").alias("_v")), "series_id").select("series_id", "tree", "_v")
    return joined.mapInArrow(run, indexed.schema)

