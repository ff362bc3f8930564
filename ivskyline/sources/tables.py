"""Readers and writers. Formats are passed through; schemas are given, never inferred from text, where the format has none."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..model import check_observations

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def observations(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """(series_id, t, v) from parquet, orc, csv or json; the last two need a schema."""
    reader = spark.read.format(kind).options(**options)
    if schema:
        reader = reader.schema(schema)
    elif kind in ("csv", "json"):
        raise ValueError(f"{kind} needs a schema")
    return check_observations(reader.load(path))


def observation_stream(spark: SparkSession, path: str, schema: str, kind: str = "parquet", **options) -> DataFrame:
    return spark.readStream.format(kind).schema(schema).options(**options).load(path)


def write_answers(df: DataFrame, path: str, by: str | None = None, mode: str = "errorifexists") -> None:
    """A view or an answer as Parquet; views are laid out by their left end, so a query prunes to the intervals it covers."""
    writer = df.write.mode(mode)
    (writer.partitionBy(by) if by else writer).parquet(path)


def write_bucketed(df: DataFrame, name: str, buckets: int, key: str = "series_id") -> None:
    """A table whose slides join without an exchange."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(name)
