"""Measures on real rows: balance, loads, comparisons, and what Spark counted."""

from __future__ import annotations

import time
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .operators import schedule
from .operators.merge import heap_merge
from .spec import RANGE, RANK, SITE


def balance(plan) -> DataFrame:
    """(range_id, n_rows, ratio): rows of each range, and in parts of the even share. Empty ranges count."""
    spark = plan.source.sparkSession
    counts = plan.routed.groupBy(RANGE).agg(F.count("*").alias("n_rows"))
    every = spark.range(plan.ranges).select(F.col("id").cast("int").alias(RANGE)).join(counts, RANGE, "left").fillna(0, ["n_rows"])
    total = F.sum("n_rows").over(Window.partitionBy(F.lit(0)))
    return every.select(RANGE, "n_rows", F.round(F.col("n_rows") * plan.ranges / total, 4).alias("ratio"))


def balance_summary(plan) -> dict[str, float]:
    r = balance(plan).agg(F.max("ratio").alias("most"), F.min("ratio").alias("least"), (F.stddev_pop("n_rows") / F.avg("n_rows")).alias("cv")).first()
    return r.asDict()


def step_load(plan, batch_rows: int, step_rows: int, how: str = "round_robin", rotate: bool = False) -> DataFrame:
    rows = plan.routed
    sent = schedule.round_robin(rows, batch_rows, plan.ranges, rotate) if how == "round_robin" else schedule.sequential(rows)
    return schedule.step_load(sent, step_rows)


def peak_load(loads: DataFrame, ranges: int) -> DataFrame:
    """(step, most, ratio): the fullest owner of each step, and in parts of the mean over all owners."""
    return loads.groupBy("step").agg(F.max("n").alias("most"), F.round(F.max("n") * ranges / F.sum("n"), 4).alias("ratio"))


def comparisons(plan) -> DataFrame:
    """(phase, n): key comparisons of the range check, the merge and the host, by the model; merge_comparisons() counts them."""
    from .cost import levels

    n = plan.routed.count()
    rows = [("range_check", n), ("merge", n * levels(plan.sites.sites)), ("host", 0)]
    return plan.source.sparkSession.createDataFrame(rows, "phase string, n long")


def merge_comparisons(plan) -> DataFrame:
    """(range_id, n, made): comparisons that an owner's heap makes when it merges its sites' streams, counted.

    Streams are given by places in the finished sequence, which compare as the keys do. One task holds one range.
    """

    def count(pdf: pd.DataFrame) -> pd.DataFrame:
        streams = [sorted((int(p),) for p in g) for _, g in pdf.groupby(SITE)["pos_in_range"]]
        merged, made = heap_merge(streams)
        n = sum(1 for _ in merged)
        return pd.DataFrame({RANGE: [pdf[RANGE].iloc[0]], "n": [n], "made": [made[0]]})

    return plan.sequence.select(RANGE, "pos_in_range", SITE).groupBy(RANGE).applyInPandas(count, f"{RANGE} int, n long, made long")


def out_of_range(plan) -> int:
    """Keys outside their range; zero if routing is right."""
    from .operators.boundaries import counted

    return plan.runs.withColumn("_again", counted(plan.boundaries)).join(plan.routed.select(SITE, RANK, RANGE), [SITE, RANK]).where(F.col("_again") != F.col(RANGE)).count()


def _stages(spark: SparkSession) -> list:
    """The stages that Spark's store still holds, behind all events sent so far."""
    sc = spark.sparkContext._jsc.sc()
    sc.listenerBus().waitUntilEmpty(60_000)
    none = spark.sparkContext._gateway.new_array(spark._jvm.double, 0)
    stages = sc.statusStore().stageList(None, False, False, none, None)
    return [stages.apply(i) for i in range(stages.size())]


def _ended(stages: list) -> int:
    """The stage of greatest number that ran to its end; -1 if there is none."""
    return max((s.stageId() for s in stages if s.status().toString() == "COMPLETE"), default=-1)


def stage_totals(stages: list) -> dict[str, float]:
    """Spark's counters over stages."""
    out = dict.fromkeys(("cpu_s", "input_mb", "shuffle_write_mb", "shuffle_rows", "spill_mb"), 0.0)
    for s in stages:
        out["cpu_s"] += s.executorCpuTime() / 1e9
        out["input_mb"] += s.inputBytes() / 1e6
        out["shuffle_write_mb"] += s.shuffleWriteBytes() / 1e6
        out["shuffle_rows"] += s.shuffleWriteRecords()
        out["spill_mb"] += s.diskBytesSpilled() / 1e6
    return out


def measured(spark: SparkSession, phases: dict[str, Callable[[], object]]) -> dict[str, dict[str, float]]:
    """Wall time of each phase, run in turn, and counters of its stages alone.

    Spark drops the stages that ended first when it holds too many, so totals before and after do not compare. While
    one stage from before a phase is held, all of the phase are; a phase too long for that is refused.
    """
    out = {}
    for name, run in phases.items():
        earlier = _stages(spark)
        newest, kept = max((s.stageId() for s in earlier), default=-1), max(_ended(earlier), 0)
        began = time.perf_counter()
        run()
        wall, stages = time.perf_counter() - began, _stages(spark)
        if stages and all(s.stageId() != kept for s in stages):
            raise ValueError("the phase has more stages than spark.ui.retainedStages lets Spark hold")
        out[name] = {"wall_s": wall} | stage_totals([s for s in stages if s.stageId() > newest])
    return out


def run(plan) -> dict[str, dict[str, float]]:
    spark = plan.source.sparkSession
    from .sources.sinks import noop

    return measured(spark, {"local_sort": lambda: plan.runs, "synchronisation": lambda: plan.boundaries, "merge": lambda: plan.sequence, "return": lambda: noop(plan.result())})
