"""Tables between the steps of an operator, in the folder that the cluster shares."""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

#: Most rows and bytes that a Python worker gets at once while a step is written.
BATCH_ROWS, BATCH_BYTES = 2_000, 2 << 20


def shared_dir(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir; where it is unset (tests on one machine), one of our own."""
    path = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not path:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        path = "file://" + tempfile.mkdtemp(prefix="keyroute-")
        spark.sparkContext.setCheckpointDir(path)
    return path.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    return os.path.join(shared_dir(spark), f"{name}-{uuid.uuid4().hex}")


@contextmanager
def small_batches(spark: SparkSession) -> Iterator[None]:
    """Within, Arrow batches hold at most BATCH_ROWS rows and BATCH_BYTES bytes, or what the session allows if that is less."""
    settings = {"spark.sql.execution.arrow.maxRecordsPerBatch": BATCH_ROWS, "spark.sql.execution.arrow.maxBytesPerBatch": BATCH_BYTES}
    before = {}
    for key, most in settings.items():
        before[key] = value = spark.conf.get(key)
        digits = "".join(c for c in value if c.isdigit())
        if not digits or not 0 < int(digits) <= most or not value.rstrip("bB").isdigit():
            spark.conf.set(key, str(most))
    try:
        yield
    finally:
        for key, value in before.items():
            spark.conf.set(key, value)


def written(df: DataFrame, name: str) -> DataFrame:
    """df as a written table: the lineage ends here, and columns and filters of later reads reach the files."""
    path = fresh_path(df.sparkSession, name)
    with small_batches(df.sparkSession):
        df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def one_row_bytes(df: DataFrame, *columns: str) -> int:
    """Bytes that the given columns hold, summed over all rows: what a broadcast would ship."""
    from pyspark.sql import functions as F

    size = sum((F.coalesce(F.octet_length(c), F.lit(0)) + F.lit(16) for c in columns), F.lit(0))
    return df.agg(F.sum(size).alias("n")).first()["n"] or 0
