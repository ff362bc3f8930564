"""Tables in the folder that all machines share."""

from __future__ import annotations

import tempfile
import uuid
from concurrent.futures import ThreadPoolExecutor

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession


def shared_root(spark: SparkSession) -> str:
    """The session's checkpoint folder. Where none is set, a temporary one, but only if driver and tasks are one machine."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if not (own := getattr(spark, "_ivskyline_root", None)):
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
        own = "file://" + tempfile.mkdtemp(prefix="ivskyline-")
        spark.sparkContext.setCheckpointDir(own)
        spark._ivskyline_root = own
    return own


def written(df: DataFrame, label: str, by: str | None = None) -> DataFrame:
    """df as Parquet in the shared folder, read back: computed once, with no lineage behind it."""
    spark = df.sparkSession
    path = f"{shared_root(spark)}/{label}-{uuid.uuid4().hex}"
    writer = df.write
    if by:
        writer = writer.partitionBy(by)
    writer.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def written_together(spark: SparkSession, **frames: DataFrame) -> dict[str, DataFrame]:
    """Several frames written at once: their jobs share the cluster, and each is small beside its fixed cost."""
    if len(frames) == 1:
        return {k: written(df, k) for k, df in frames.items()}
    with ThreadPoolExecutor(len(frames)) as pool:
        jobs = {k: pool.submit(inheritable_thread_target(spark)(written), df, k) for k, df in frames.items()}
        return {k: job.result() for k, job in jobs.items()}
