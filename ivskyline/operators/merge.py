"""Local skylines to the global one.

A row that some row dominates is dominated by a member of some partition's local skyline, so only local members need be compared. How they are depends on
their measured size: below a cap they are broadcast and each partition filters its own; beyond it they are dealt into blocks of falling sum, and each pair of
blocks is one task's work.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import kernels
from ..store import written

BROADCAST_BYTES = 32 << 20


def matrix(column: pa.Array) -> np.ndarray:
    """A list column of equal lengths as a matrix."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if isinstance(column, pa.ChunkedArray):
        column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], column.type)
    flat = column.flatten()
    if pa.types.is_decimal(flat.type):
        values = np.array(flat.to_pylist(), dtype=object)
    else:
        values = flat.to_numpy(zero_copy_only=False)
    if values.dtype.kind == "f" and np.isnan(values).any():
        raise ValueError("NaN in a series")
    return values.reshape(len(column), -1) if len(column) else values.reshape(0, 0)


def local_skylines(slices: DataFrame, block: int = 8192) -> DataFrame:
    """(series_id, vals) of the rows that no row of their own partition's batches so far dominates."""

    def run(batches):
        held = None
        for batch in batches:
            t = pa.Table.from_batches([batch])
            held = t if held is None else pa.concat_tables([held, t])
            if held.num_rows >= block:
                held = held.take(pa.array(kernels.sort_filter(matrix(held["vals"]))))
                if held.num_rows >= block // 2:  # most stay: pass them on, the merge settles the rest
                    yield from held.to_batches()
                    held = None
        if held is not None and held.num_rows:
            yield from held.take(pa.array(kernels.sort_filter(matrix(held["vals"])))).to_batches()

    return slices.select("series_id", "vals").mapInArrow(run, slices.select("series_id", "vals").schema)


def broadcast_filter(local: DataFrame) -> DataFrame:
    """Each local row against all of them, which the driver holds: only below a checked size."""
    rivals = matrix(local.select("vals").toArrow()["vals"])
    rivals = rivals[kernels.sort_filter(rivals)] if len(rivals) else rivals
    shared = local.sparkSession.sparkContext.broadcast(rivals)

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                lost = kernels.dominated(matrix(batch.column(1)), shared.value)
                yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(~lost))], ["series_id"])

    return local.mapInArrow(run, local.select("series_id").schema)


def block_triangle(local: DataFrame, blocks: int) -> DataFrame:
    """Rows dealt into blocks by their sum; a block meets itself and those of no smaller sums, one task to a pair of blocks."""
    kind = local.schema["vals"].dataType.elementType.simpleString()
    zero = F.lit(0).cast("decimal(38,0)" if kind == "bigint" else kind)
    scored = local.withColumn("score", F.aggregate("vals", zero, lambda a, x: (a + x).cast(zero_type(kind))).cast("double"))
    cuts = scored.approxQuantile("score", [k / blocks for k in range(1, blocks)], 0.01) if blocks > 1 else []
    number = sum((F.when(F.col("score") >= c, 1).otherwise(0) for c in sorted(set(cuts))), F.lit(0))
    dealt = scored.withColumn("b", number)
    n = len(set(cuts)) + 1
    # sums of doubles may round to one another's side of a cut, so neighbours are met as well
    targets = dealt.select("series_id", "vals", F.col("b").alias("tb"), F.explode(F.sequence(F.greatest(F.col("b") - 1, F.lit(0)), F.lit(n - 1))).alias("sb"))
    sources = dealt.select("vals", F.col("b").alias("sb"), F.explode(F.sequence(F.lit(0), F.least(F.col("b") + 1, F.lit(n - 1)))).alias("tb"))
    schema = f"series_id {local.schema['series_id'].dataType.simpleString()}, lost boolean"

    def one(left: pa.Table, right: pa.Table) -> pa.Table:
        t = matrix(left["vals"]) if left.num_rows else np.empty((0, 0))
        lost = kernels.dominated(t, matrix(right["vals"])) if left.num_rows and right.num_rows else np.zeros(left.num_rows, dtype=bool)
        return pa.table({"series_id": left["series_id"], "lost": pa.array(lost)})

    flags = targets.groupBy("tb", "sb").cogroup(sources.groupBy("tb", "sb")).applyInArrow(one, schema)
    return flags.groupBy("series_id").agg(F.bool_or("lost").alias("lost")).where("not lost").select("series_id")


def zero_type(kind: str) -> str:
    return "decimal(38,0)" if kind == "bigint" else kind


def pivots(slices: DataFrame, k: int = 16) -> DataFrame:
    """slices without the rows that one of k strong rows dominates: the k of greatest sum and the k of greatest least value."""
    kind = slices.schema["vals"].dataType.elementType.simpleString()
    total = F.aggregate("vals", F.lit(0).cast("double"), lambda a, x: a + x.cast("double"))
    best = [slices.orderBy(order.desc(), "series_id").limit(k).select("vals") for order in (total, F.array_min("vals"))]
    rows = np.array([r.vals for part in best for r in part.collect()], dtype=object if kind.startswith("decimal") else None)  # 2k rows
    shared = slices.sparkSession.sparkContext.broadcast(rows)

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                lost = kernels.dominated(matrix(batch.column(batch.schema.get_field_index("vals"))), shared.value)
                yield batch.filter(pa.array(~lost))

    return slices.mapInArrow(run, slices.schema) if len(rows) else slices


def settled(local: DataFrame, how: str = "auto", cap: int = BROADCAST_BYTES) -> DataFrame:
    """(series_id) of the skyline among local members (series_id, vals), a written table: by its size, broadcast or in blocks of about the cap."""
    blocks = 4
    if how == "auto":
        r = local.agg(F.count("*").alias("n"), F.max(F.size("vals")).alias("m")).first()
        size = r.n * (r.m or 0) * 8
        how, blocks = "broadcast" if size <= cap else "triangle", max(2, -(-size // cap))
    return broadcast_filter(local) if how == "broadcast" else block_triangle(local, blocks)


def global_skyline(slices: DataFrame, how: str = "auto", cap: int = BROADCAST_BYTES) -> DataFrame:
    """(series_id) of the skyline of slices (series_id, vals)."""
    return settled(written(local_skylines(slices), "local-skylines"), how, cap)
