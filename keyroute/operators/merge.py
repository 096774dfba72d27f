"""Owners merge keys to pull sequences: for each record of a range, the site it comes from."""

from __future__ import annotations

import heapq
from collections.abc import Iterable, Iterator, Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.materialise import materialise
from ..spec import RANGE, RANK, SITE, SortSpec
from .runs import ROW_BITS


def pull_sequence(routed: DataFrame, spec: SortSpec, ranges: int, sites: int, carry_rank: bool = False, packed: Sequence[tuple[int, int]] | None = None) -> DataFrame:
    """(range_id, pos_in_range, site): keys order the rows of each owner and are then dropped.

    carry_rank keeps the ranks too, which a distributed gather then need not recover. packed: for each range its owner
    and the rows of earlier ranges there; without it each range has an owner of its own.
    """
    row = F.monotonically_increasing_id().bitwiseAND((1 << ROW_BITS) - 1)
    if packed is None:
        ordered, at = routed.repartitionById(ranges, RANGE), row + 1
    else:
        owner, before = (F.element_at(F.array(*[F.lit(p[i]) for p in packed]), F.col(RANGE) + 1) for i in (0, 1))
        ordered, at = routed.repartitionById(max(p[0] for p in packed) + 1, owner), row + 1 - before
    ordered = ordered.sortWithinPartitions(*([] if packed is None else [RANGE]), *spec.order(), SITE, RANK)
    site = F.col(SITE).cast("smallint" if sites <= 32_767 else "int")
    return materialise(ordered.select(RANGE, at.alias("pos_in_range"), site.alias(SITE), *([RANK] if carry_rank else [])), "sequence")


def packing(counts: Sequence[int], owner_of: Sequence[int]) -> list[tuple[int, int]]:
    """For each range its owner, and the rows of earlier ranges with that owner."""
    load: dict[int, int] = {}
    out = []
    for n, owner in zip(counts, owner_of, strict=True):
        out.append((owner, load.get(owner, 0)))
        load[owner] = load.get(owner, 0) + n
    return out


def range_starts(sequence: DataFrame) -> DataFrame:
    """(range_id, n, start): one row for each range that has rows."""
    sizes = sequence.groupBy(RANGE).agg(F.count("*").alias("n"))
    return sizes.withColumn("start", F.coalesce(F.sum("n").over(Window.orderBy(RANGE).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))


def concat(sequence: DataFrame) -> DataFrame:
    """The sequences of all ranges as one: (pos, range_id, pos_in_range, site)."""
    starts = F.broadcast(range_starts(sequence).select(RANGE, "start"))  # a row for each range
    return sequence.join(starts, RANGE).select((F.col("start") + F.col("pos_in_range")).alias("pos"), RANGE, "pos_in_range", SITE, *([RANK] if RANK in sequence.columns else []))


def heap_merge(streams: Iterable[Iterable[tuple]]) -> tuple[Iterator[tuple], list[int]]:
    """Streams of (key, ...) tuples merged, and a counter of the key comparisons made."""
    made = [0]

    class Counted:
        __slots__ = ("item", "order")

        def __init__(self, item, order):
            self.item, self.order = item, order

        def __lt__(self, other):
            made[0] += 1
            return (self.item[0], self.order) < (other.item[0], other.order)

    def tagged(stream, i):
        for item in stream:
            yield Counted(item, i)

    return (c.item for c in heapq.merge(*(tagged(s, i) for i, s in enumerate(streams)))), made
