"""Event streams: windows, joins, deduplication, and sorted runs from micro-batches."""

from __future__ import annotations

import os
import uuid
from collections.abc import Callable, Iterator, Sequence

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..sources.materialise import work_dir
from ..spec import RANK, SITE, SortSpec


def event_stream(spark: SparkSession, folder: str, name: str = "events.parquet", max_files: int = 1) -> DataFrame:
    """The files named so in folder, as a stream of fixed schema; ts as a timestamp, which watermarks ask for."""
    schema = spark.read.parquet(os.path.join(folder, name)).schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", name if not name.endswith("/") else "*").option("maxFilesPerTrigger", max_files).parquet(folder)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def in_files(events: DataFrame, key: str, n: int, path: str) -> str:
    """events as n files in path, one after another by ranges of a numeric key: what a stream reads as n micro-batches."""
    lo, hi = events.agg(F.min(key), F.max(key)).first()
    for i in range(n):
        low, high = ((hi + 1 - lo) * k // n + lo for k in (i, i + 1))
        events.where((F.col(key) >= low) & (F.col(key) < high)).coalesce(1).write.mode("append").parquet(path)
    return path


def batch_stream(spark: SparkSession, path: str, schema) -> DataFrame:
    """The files of a folder, the oldest first, one in each micro-batch."""
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, width: str, delay: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total"))


def sliding(events: DataFrame, width: str, slide: str, delay: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.window("ts", width, slide)).agg(F.count("*").alias("n"))


def session(events: DataFrame, gap: str, delay: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def deduplicated(events: DataFrame, keys: list[str], delay: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(keys)


def interval_join(left: DataFrame, right: DataFrame, key: str, within: str, delay: str = "10 minutes") -> DataFrame:
    """Pairs of equal key whose right time follows the left one within the interval; both sides' state is bounded."""
    a, b = left.withWatermark("ts", delay).alias("a"), right.withWatermark("ts", delay).alias("b")
    on = F.expr(f"a.{key} = b.{key} AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL {within}")
    return a.join(b, on).select(F.col(f"a.{key}").alias(key), F.col("a.event_id").alias("left_id"), F.col("b.event_id").alias("right_id"))


def ranged(events: DataFrame, boundaries) -> DataFrame:
    """Stream-static: each event with its key range; the boundary table is part of the plan."""
    from ..operators.routing import range_of

    return events.withColumn(boundaries.spec.names[0], F.col(boundaries.spec.keys[0])).withColumn("range_id", range_of(boundaries)).drop(boundaries.spec.names[0])


class OrderedRelease(StatefulProcessor):
    """Holds a user's events and gives them out in time order once the watermark has passed them."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.held = handle.getListState("held", "event_id long, ts timestamp")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        for pdf in rows:
            for r in pdf.itertuples():
                self.held.appendValue((int(r.event_id), r.ts.to_pydatetime()))
                self.handle.registerTimer(int(r.ts.timestamp() * 1000) + 1)
        yield from ()

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        upto = timerValues.getCurrentWatermarkInMs()
        rows = sorted(self.held.get(), key=lambda r: (r[1], r[0]))
        out = [r for r in rows if r[1].timestamp() * 1000 < upto]
        self.held.clear()
        for r in rows[len(out) :]:
            self.held.appendValue(tuple(r))
        if out:
            yield pd.DataFrame({"user_id": [key[0]] * len(out), "event_id": [r[0] for r in out], "ts": [r[1] for r in out]})

    def close(self) -> None:
        pass


def ordered_release(events: DataFrame, delay: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy("user_id").transformWithStateInPandas(OrderedRelease(), "user_id long, event_id long, ts timestamp", "append", "eventtime")


def finish(stream: DataFrame, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Run a stream over what is there now and read back what it wrote."""
    return finish_counted(stream, mode, checkpoint)[0]


def finish_counted(stream: DataFrame, mode: str = "append", checkpoint: str | None = None, keys: Sequence[str] = ()) -> tuple[DataFrame, dict[str, int]]:
    """The same, with the numbers of micro-batches and of rows that came behind the watermark and were dropped.

    mode update: keys tell groups apart, and each has the row of its last change.
    """
    spark = stream.sparkSession
    out = os.path.join(work_dir(spark), f"stream-{uuid.uuid4().hex}")
    checkpoint = checkpoint or f"{out}-state"

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    run = writer.format("parquet").start(out) if mode == "append" else writer.foreachBatch(keep).start()
    run.awaitTermination()
    progress = [p for p in run.recentProgress if p["numInputRows"]]
    counts = {"batches": len(progress), "late": sum(o["numRowsDroppedByWatermark"] for p in run.recentProgress for o in p["stateOperators"])}
    rows = spark.read.schema(stream.schema if mode == "append" else T.StructType([*stream.schema.fields, T.StructField("batch", T.IntegerType())])).parquet(out)
    if mode == "complete":
        rows = rows.where(F.col("batch") == rows.agg(F.max("batch")).first()[0]).drop("batch")
    elif mode == "update":
        rows = rows.groupBy(*keys).agg(F.max_by(F.struct(*stream.columns), "batch").alias("r")).select("r.*")
    return rows, counts


def sorted_runs(events: DataFrame, spec: SortSpec, path: str, runs_a_batch: int = 4, on_batch: Callable[[int], None] | None = None) -> DataFrame:
    """Each micro-batch becomes up to runs_a_batch sorted runs with ranks, as if they were sites: (site, local_rank, keys, fields).

    Each of its tasks sorts its own rows. A batch that is retried replaces its own runs.
    """
    from ..operators.runs import ROW_BITS

    def add(batch: DataFrame, number: int) -> None:
        rows = batch.repartition(runs_a_batch).withColumn(SITE, F.lit(number * runs_a_batch) + F.spark_partition_id())
        rows = spec.select(rows, SITE).sortWithinPartitions(*spec.order(), *spec.tie_order())
        rank = F.monotonically_increasing_id().bitwiseAND((1 << ROW_BITS) - 1)
        rows.select(SITE, rank.alias(RANK), *[c for c in rows.columns if c != SITE]).write.mode("overwrite").parquet(f"{path}/batch={number}")
        if on_batch:
            on_batch(number)

    events.writeStream.foreachBatch(add).option("checkpointLocation", f"{path}-state").trigger(availableNow=True).start().awaitTermination()
    return events.sparkSession.read.parquet(path).drop("batch")
