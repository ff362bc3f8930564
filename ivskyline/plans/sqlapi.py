"""The method from SQL: a table function over packed rows, and views of what an index holds."""

from __future__ import annotations

from pyspark.sql import Row, SparkSession
from pyspark.sql.functions import udtf

from ..functions import kernels


@udtf(returnType="series_id bigint")
class IntervalSkylineRows:
    """interval_skyline_rows(TABLE(packed) WITH SINGLE PARTITION, i, j): skyline ids of rows (series_id, lo, vals).

    For interactive sets: the rows meet in one task, as in any table function over a single partition. Large sets go through the DataFrame operators.
    """

    def __init__(self):
        self.ids, self.values, self.range = [], [], None

    def eval(self, row: Row, i: int, j: int):
        self.range = (i, j)
        self.ids.append(row["series_id"])
        self.values.append(row["vals"][i - row["lo"] : j - row["lo"] + 1])

    def terminate(self):
        import numpy as np

        if self.ids:
            for k in kernels.sort_filter(np.array(self.values)):
                yield (self.ids[k],)


def register_sql(spark: SparkSession, index=None) -> None:
    """Registers the table function and, for an index, the views nrsky, series and window_state."""
    spark.udtf.register("interval_skyline_rows", IntervalSkylineRows)
    if index is not None:
        index.view.nrsky.createOrReplaceTempView("nrsky")
        index.view.packed.createOrReplaceTempView("series")
        w = index.view.window
        spark.createDataFrame([(w.t_c, w.w)], "t_c long, w int").createOrReplaceTempView("window_state")
