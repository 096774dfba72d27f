"""Positions in a global order without one large partition."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..operators.runs import ROW_BITS
from ..sources.materialise import materialise


def with_positions(ordered: DataFrame, name: str = "ordered") -> DataFrame:
    """pos (from 1) of each row of a frame whose partitions follow each other in order.

    Rows are numbered within partitions and written; partition sizes, one row each, give the offsets.
    """
    ids = F.monotonically_increasing_id()
    low = ids.bitwiseAND((1 << ROW_BITS) - 1)
    rows = materialise(ordered.withColumns({"_part": F.shiftright(ids, ROW_BITS), "_row": low}), name)
    sizes = rows.groupBy("_part").agg(F.count("*").alias("n"))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    starts = sizes.select("_part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("_start"))
    return rows.join(F.broadcast(starts), "_part").withColumn("pos", F.col("_start") + F.col("_row") + 1).drop("_part", "_row", "_start")


def numbered(df: DataFrame, order: Sequence[Column]) -> DataFrame:
    """df with pos, its row's place in the given order."""
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return with_positions(df.repartitionByRange(n, *order).sortWithinPartitions(*order))
