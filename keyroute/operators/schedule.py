"""The order in which sites send: round robin over the ranges, or range after range."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..spec import RANGE, RANK, SITE


def _ordered(routed: DataFrame, *order) -> DataFrame:
    return routed.withColumn("send_order", F.row_number().over(Window.partitionBy(SITE).orderBy(*order)).cast("long"))


def round_robin(routed: DataFrame, batch_rows: int, ranges: int, rotate: bool = False) -> DataFrame:
    """Batches of batch_rows keys, one range after the other, then the second batches; rotate: site i begins at range i."""
    within = F.row_number().over(Window.partitionBy(SITE, RANGE).orderBy(RANK))
    batch = F.floor((within - 1) / batch_rows).cast("long")
    turn = F.pmod(F.col(RANGE) - F.col(SITE), F.lit(ranges)) if rotate else F.col(RANGE)
    return _ordered(routed.withColumn("batch_no", batch), "batch_no", turn, RANK)


def sequential(routed: DataFrame) -> DataFrame:
    """All keys of the first range, then of the second."""
    return _ordered(routed.withColumn("batch_no", F.lit(0).cast("long")), RANGE, RANK)


def step_load(scheduled: DataFrame, step_rows: int) -> DataFrame:
    """(step, range_id, n): rows that an owner gets while each site sends step_rows rows."""
    step = F.floor((F.col("send_order") - 1) / step_rows).cast("long")
    return scheduled.groupBy(step.alias("step"), RANGE).agg(F.count("*").alias("n"))
