"""A view's state on disk: one directory for each epoch, and a pointer row that is written last.

A reader takes the greatest epoch that has a pointer, so tables of a run that died half-way are never seen.
"""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.utils import AnalysisException

from ..model import BaseWindow
from ..operators.slide import View

TABLES = ("packed", "nrsky", "recent", "sky", "witness")
POINTER = "epoch long, t_c long, w int"


def save(view: View, root: str, epoch: int) -> None:
    for name in TABLES:
        frame = getattr(view, name)
        writer = frame.write.mode("overwrite")
        (writer.partitionBy("lo") if name == "nrsky" else writer).parquet(f"{root}/{name}/{epoch}")
    row = view.packed.sparkSession.createDataFrame([(epoch, view.window.t_c, view.window.w)], POINTER)
    row.coalesce(1).write.mode("overwrite").parquet(f"{root}/window_state/{epoch}")


def load(spark: SparkSession, root: str) -> tuple[int, View] | None:
    """(epoch, view) of the latest complete epoch."""
    try:
        row = spark.read.schema(POINTER).parquet(f"{root}/window_state/*").orderBy(F.col("epoch").desc()).first()
    except AnalysisException:
        return None
    if row is None:
        return None
    frames = {name: spark.read.parquet(f"{root}/{name}/{row.epoch}") for name in TABLES}
    frames["nrsky"] = frames["nrsky"].select(F.col("lo").cast("long").alias("lo"), "hi", "series_id")
    return row.epoch, View(BaseWindow(row.t_c, row.w), **frames)
