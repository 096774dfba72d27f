"""Tables written between phases: later phases read what the files hold, whatever is lost or retried."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def work_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir, which the cluster shares; one of our own only where it is unset on a single machine."""
    path = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not path:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        path = "file://" + tempfile.mkdtemp(prefix="keyroute-")
        spark.sparkContext.setCheckpointDir(path)
    return path.rstrip("/")


def materialise(df: DataFrame, name: str, path: str | None = None, by: str | None = None) -> DataFrame:
    """df, written to a folder of its own and read back with the same columns; by: a column with a folder for each value."""
    path = path or os.path.join(work_dir(df.sparkSession), f"{name}-{uuid.uuid4().hex}")
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
