"""Streams over files equal the batch result; state survives a restart."""

import os

import pytest
from pyspark.sql import functions as F

from keyroute import streaming
from keyroute.sources.tables import table


@pytest.fixture(scope="module")
def folder(spark, small, tmp_path_factory):
    """events in three files, in order of time."""
    path = str(tmp_path_factory.mktemp("events"))
    e = table(spark, small, "events").orderBy("event_id")
    n = e.count()
    for i in range(3):
        part = e.where((F.col("event_id") >= i * n // 3) & (F.col("event_id") < (i + 1) * n // 3))
        part.coalesce(1).write.parquet(f"{path}/tmp{i}")
        name = next(f for f in os.listdir(f"{path}/tmp{i}") if f.endswith(".parquet"))
        os.rename(f"{path}/tmp{i}/{name}", f"{path}/events{i}.parquet")
    return path


def stream(spark, folder, small):
    schema = table(spark, small, "events").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("pathGlobFilter", "events*.parquet").parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def test_windows_over_batches(spark, folder, small):
    got = streaming.finish(streaming.tumbling(stream(spark, folder, small), "1 hour"), "complete")
    assert got.agg(F.sum("n")).first()[0] == 1000
    append = streaming.finish(streaming.tumbling(stream(spark, folder, small), "1 hour"))
    assert 0 < append.agg(F.sum("n")).first()[0] <= 1000  # the last windows are still open


def test_restart_continues(spark, folder, small, tmp_path):
    first = streaming.finish(streaming.deduplicated(stream(spark, folder, small), ["event_id"]), checkpoint=f"{tmp_path}/state")
    assert first.count() == 1000
    again = streaming.deduplicated(stream(spark, folder, small), ["event_id"])
    again.writeStream.format("parquet").option("checkpointLocation", f"{tmp_path}/state").trigger(availableNow=True).start(f"{tmp_path}/none").awaitTermination()
    assert not [f for _, _, names in os.walk(f"{tmp_path}/none") for f in names if f.startswith("part-")]


def test_interval_join(spark, folder, small):
    e = stream(spark, folder, small)
    clicks, buys = e.where("event_type = 'click'"), stream(spark, folder, small).where("event_type = 'purchase'")
    got = {(r["left_id"], r["right_id"]) for r in streaming.finish(streaming.interval_join(clicks, buys, "user_id", "1 HOUR")).collect()}
    b = table(spark, small, "events")
    l, r = b.where("event_type = 'click'").alias("l"), b.where("event_type = 'purchase'").alias("r")
    want = {(x[0], x[1]) for x in l.join(r, F.expr("l.user_id = r.user_id AND r.ts >= l.ts AND r.ts <= l.ts + INTERVAL 1 HOUR")).select("l.event_id", "r.event_id").collect()}
    assert got == want


def test_ordered_release(spark, folder, small):
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    got = streaming.finish(streaming.ordered_release(stream(spark, folder, small))).collect()
    assert got
    by_user = {}
    for r in got:
        by_user.setdefault(r["user_id"], []).append((r["ts"], r["event_id"]))
    assert all(len(set(v)) == len(v) for v in by_user.values())
    assert len(got) <= 1000
