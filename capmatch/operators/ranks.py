"""Dense numbers over a whole table without a window over it."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources.storage import durable


def numbered(rows: DataFrame, by: Sequence[Column | str], into: str = "number") -> DataFrame:
    """``rows`` with their place by ``by`` from 0 (which should tell rows apart).

    Rows are dealt by range and numbered in each range; of the ranges only their counts
    reach the driver. The dealt table is written first, so a lost task can't deal anew.
    """
    keys = [F.col(c) if isinstance(c, str) else c for c in by]
    placed = durable(rows.repartitionByRange(*keys).withColumn("_range", F.spark_partition_id()), "ranges")
    before, starts = 0, []
    for r in placed.groupBy("_range").count().orderBy("_range").collect():
        starts.append((r["_range"], before))
        before += r["count"]
    offsets = placed.sparkSession.createDataFrame(starts, "_range int, _before long")
    inside = F.row_number().over(W.partitionBy("_range").orderBy(*keys))
    return placed.join(F.broadcast(offsets), "_range").withColumn(into, F.col("_before") + inside - 1).drop("_range", "_before")
