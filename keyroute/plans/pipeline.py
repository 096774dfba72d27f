"""Merging and delivery by sub-phases: finished ranges are delivered while later ones merge."""

from __future__ import annotations

from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import gather, merge
from ..sources.materialise import materialise
from ..spec import POS, RANGE, restored
from .krs import SortPlan


@dataclass
class SubPhase:
    number: int
    ranges: range
    first_pos: int
    last_pos: int
    sequence: DataFrame


def slices(ranges: int, v: int) -> list[range]:
    """Ranges in v consecutive parts of almost equal length."""
    cuts = [ranges * i // v for i in range(v + 1)]
    return [range(a, b) for a, b in zip(cuts, cuts[1:], strict=False)]


def subphases(plan: SortPlan, v: int) -> Iterator[SubPhase]:
    """Parts of the pull sequence in order; part k + 1 merges in the background while part k is used.

    Keys are routed once, into one folder for each part; a part's merge reads its own folder.
    """
    parts = slices(plan.ranges, v)
    number = F.lit(0)
    for k, part in enumerate(parts[1:], 1):
        number = F.when(F.col(RANGE) >= part.start, k).otherwise(number)
    routed = materialise(plan.routed.withColumn("_part", number), "routed", by="_part")

    def merged(k: int) -> tuple[DataFrame, int]:
        rows = routed.where(F.col("_part") == k).drop("_part")
        sequence = merge.pull_sequence(rows, plan.spec, plan.ranges, plan.sites.sites, carry_rank=True)
        return sequence, sequence.count()

    done = 0
    with ThreadPoolExecutor(1) as pool:
        coming = pool.submit(merged, 0)
        for k, part in enumerate(parts):
            sequence, n = coming.result()
            if k + 1 < v:
                coming = pool.submit(merged, k + 1)
            yield SubPhase(k, part, done + 1, done + n, sequence)
            done += n


def subphase_table(plan: SortPlan, v: int) -> DataFrame:
    rows = [(s.number, s.first_pos, s.last_pos, s.last_pos - s.first_pos + 1) for s in subphases(plan, v)]
    return plan.source.sparkSession.createDataFrame(rows, "subphase int, first_pos long, last_pos long, n long")


def emit(plan: SortPlan, v: int) -> Iterator[DataFrame]:
    """Ordered rows of each sub-phase as soon as its own ranges are merged, from its own sequence."""
    for s in subphases(plan, v):
        rows = gather.by_rank(s.sequence, plan.runs, plan.spec).withColumn(POS, F.col(POS) + (s.first_pos - 1)).orderBy(POS)
        yield restored(rows, plan.names)
