"""What the text operators share: table access, shared folders, identifiers."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Stands for a null identifier while keys are compared; it sorts before every other.
NULL_ID = -(2**63)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_root(spark: SparkSession) -> str:
    """The folder that all machines see. Where the session names none, a temporary one, but only if driver and tasks are one machine."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if not (own := getattr(spark, "_ivskyline_shared", None)):
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
        own = "file://" + tempfile.mkdtemp(prefix="ivskyline-")
        spark.sparkContext.setCheckpointDir(own)
        spark._ivskyline_shared = own
    return own


def shared_path(spark: SparkSession, label: str) -> str:
    return f"{shared_root(spark)}/{label}-{uuid.uuid4().hex}"


def written(df: DataFrame, label: str) -> DataFrame:
    """df as a Parquet table in the shared folder: cuts the lineage and is computed once."""
    spark = df.sparkSession
    path = shared_path(spark, label)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def publish(fs, temporary: str, target: str) -> None:
    """Renames a whole file into place. A task that runs again brings the same bytes, so what stands there may go."""
    try:
        fs.move(temporary, target)
    except OSError:
        if not fs.get_file_info(target).is_file:
            raise
        fs.delete_file(target)
        fs.move(temporary, target)


def checkpointed(df: DataFrame) -> DataFrame:
    """For small frames: a reliable checkpoint, whose files go when the frame is no longer used."""
    shared_root(df.sparkSession)
    return df.checkpoint(eager=True)


def partitions(spark: SparkSession, least: int = 1) -> int:
    return max(least, int(spark.conf.get("spark.sql.shuffle.partitions")))


#: Keys that hold more than one row in HOT are joined by broadcast; there are fewer than HOT of them, whatever the data.
HOT = 1000


def joined(left: DataFrame, key: str, right: DataFrame, rows: str, total: int, how: str = "inner") -> DataFrame:
    """left with the columns that right, one row to a key, has for its key.

    rows is the column of right that says how many rows of left have the key, total how many left has. The few keys that hold more than a share 1/HOT of
    all rows come by broadcast and their rows stay where they are; no other key can fill a task, so the rest is shuffled. how: inner or left.
    """
    values = [c for c in right.columns if c not in (key, rows)]
    kind = left.schema[key].dataType
    hot = right.where(F.col(rows) * HOT > total).select(F.col(key).alias("_hot_key"), F.struct(*values).alias("_hot"))
    rest = right.where(F.col(rows) * HOT <= total).select(F.col(key).alias("_rest_key"), F.struct(*values).alias("_rest"))
    near = left.join(F.broadcast(hot), F.col(key) == F.col("_hot_key"), "left")
    # rows that are served go anywhere: each key has one row in rest, and what a served row might meet there by chance is not looked at
    anywhere = F.xxhash64(*left.columns).cast(kind)
    far = near.withColumn("_to", F.when(F.col("_hot_key").isNull(), F.col(key)).otherwise(anywhere)).join(rest, F.col("_to") == F.col("_rest_key"), "left")
    if how == "inner":
        far = far.where(F.col("_hot_key").isNotNull() | F.col("_rest_key").isNotNull())
    value = lambda c: F.when(F.col("_hot_key").isNotNull(), F.col("_hot")[c]).otherwise(F.col("_rest")[c]).alias(c)
    return far.select(*[F.col(c) for c in left.columns], *[value(c) for c in values])


def numbered(df: DataFrame, key: str, value: str) -> tuple[DataFrame, DataFrame | None]:
    """((key, value) with value's null as '' and a null key as NULL_ID, names). Keys are unique in it.

    Only where some key repeats (a look at the key column alone tells) are rows numbered anew, in the order of key, then value; names (number, name)
    then tells what they were called, and is None otherwise.
    """
    out = df.select(F.coalesce(F.col(key).cast("long"), F.lit(NULL_ID)).alias(key), F.coalesce(F.col(value), F.lit("")).alias(value))
    if out.groupBy(key).agg(F.count("*").alias("n")).where("n > 1").isEmpty():
        return out, None
    ranges = written(out.repartitionByRange(partitions(df.sparkSession), key, value).withColumn("_part", F.spark_partition_id()), "ranges")
    sizes = ranges.groupBy("_part").agg(F.count("*").alias("_n"))
    before = sizes.select(F.col("_part").alias("_p"), (F.sum("_n").over(Window.orderBy("_part")) - F.col("_n")).alias("_before"))
    own = F.row_number().over(Window.partitionBy("_part").orderBy(key, value))
    rows = written(ranges.withColumn("_own", own).join(F.broadcast(before), F.col("_part") == F.col("_p")).select((F.col("_before") + F.col("_own")).cast("long").alias("_number"), key, value), "numbered")
    return rows.select(F.col("_number").alias(key), value), rows.select(F.col("_number").alias("number"), F.col(key).alias("name"))


def shown_id(column: str):
    """The identifier with NULL_ID turned back to null."""
    return F.when(F.col(column) != NULL_ID, F.col(column)).alias(column)


def held_out(modulus: int, remainder: int, key: str = "doc_id") -> Column:
    """Whether a row is kept from training: crc32 of its id as text, modulo `modulus`. Null ids are not."""
    return F.coalesce(F.pmod(F.crc32(F.col(key).cast("string")), F.lit(modulus)) == remainder, F.lit(False))
