"""Many queries in one job.

Where a view and its window's values are below a checked size, every task holds them and answers its share of the queries from arrays, by the method asked for. Beyond it
the same method runs distributed: for the view the queries join it, each (query, stored row) pair within reach, then the same tie checks as for one query, for all at once; on the fly, all thresholds come from one
scan; the baseline takes the queries one after the other.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import kernels
from ..functions.local import LocalIndex
from . import naive, otf
from .merge import matrix

HELD_BYTES = 64 << 20


def local_index(packed: DataFrame, lo: int, hi: int, view: bool = True) -> tuple[pa.Array, LocalIndex]:
    """(ids, index) of a window that fits one machine; packed is read whole, so callers check its size."""
    t = packed.select("series_id", F.slice("vals", (F.lit(lo) - F.col("lo") + 1).cast("int"), hi - lo + 1).alias("vals")).orderBy("series_id").toArrow()
    return t["series_id"].combine_chunks(), LocalIndex(matrix(t["vals"]), hi, view)


def query_many(packed: DataFrame, nrsky: DataFrame, queries: DataFrame, lo: int, hi: int, held: int = HELD_BYTES, method: str = "view") -> DataFrame:
    """(query_id, series_id) for queries (query_id, lo, hi) within [lo:hi]."""
    n = packed.count()
    if n * (hi - lo + 1) * 16 > held:
        if method == "fly":
            return otf.query_many(packed, queries)
        if method == "naive":
            return naive.sort_filter_many(packed, [(q.query_id, q.lo, q.hi) for q in queries.collect()])  # a list that a user writes
        return joined(packed, nrsky, queries, lo)
    spark = packed.sparkSession
    ids, index = local_index(packed, lo, hi, method == "view")
    shared = spark.sparkContext.broadcast((ids, index))
    kind = packed.schema["series_id"].dataType.simpleString()

    def run(batches):
        names, own = shared.value
        answer = getattr(own, method)
        for batch in batches:
            asked, found = [], []
            for q, i, j in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                rows = answer(i, j)
                asked.append(np.full(len(rows), q))
                found.append(rows)
            if asked:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(asked), pa.int32()), names.take(pa.array(np.concatenate(found)))], ["query_id", "series_id"])

    spread = queries.select(F.col("query_id").cast("int"), F.col("lo").cast("long"), F.col("hi").cast("long")).repartition(spark.sparkContext.defaultParallelism, "query_id")
    return spread.mapInArrow(run, f"query_id int, series_id {kind}")


def joined(packed: DataFrame, nrsky: DataFrame, queries: DataFrame, first: int) -> DataFrame:
    """The same by joins; first is the left end of packed's window. Queries are a list that a user writes, so they are broadcast."""
    asked = F.broadcast(queries.select(F.col("query_id").cast("int").alias("query_id"), F.col("lo").alias("i"), F.col("hi").alias("j")))
    rows = nrsky.join(asked, (F.col("lo") >= F.col("i")) & (F.col("hi") <= F.col("j")))
    crowds = nrsky.groupBy("lo", "hi").agg(F.count("*").alias("n"))
    counted = rows.join(crowds, ["lo", "hi"])
    single = counted.where("n = 1").select("query_id", "series_id")
    several = counted.where("n > 1").select("query_id", "i", "j", "lo", "hi", "series_id")
    own = packed.select(F.col("series_id").alias("s"), "vals")
    at = lambda a, b: F.slice("vals", (F.col(a) - first + 1).cast("int"), (F.col(b) - F.col(a) + 1).cast("int"))
    valued = several.join(own, F.col("series_id") == F.col("s")).select("query_id", "lo", "hi", "series_id", at("lo", "hi").alias("tie"), at("i", "j").alias("vals"))
    n = F.count("*").over(Window.partitionBy("query_id", "lo", "hi", "tie"))
    tied = valued.withColumn("n", n)

    def one(t: pa.Table) -> pa.Table:
        return t.select(["query_id", "series_id"]).take(pa.array(kernels.sort_filter(matrix(t["vals"]))))

    crowd = tied.where("n > 1").select("query_id", "lo", "hi", "tie", "series_id", "vals")
    passed = crowd.groupBy("query_id", "lo", "hi", "tie").applyInArrow(one, crowd.select("query_id", "series_id").schema)
    return single.unionByName(tied.where("n = 1").select("query_id", "series_id")).unionByName(passed).distinct()
