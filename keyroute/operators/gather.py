"""Records in pull order, without comparing a key."""

from __future__ import annotations

from collections.abc import Iterable, Iterator, Sequence
from itertools import islice

from pyspark.sql import DataFrame, Row, Window
from pyspark.sql import functions as F

from ..spec import POS, RANGE, RANK, SITE, SortSpec, quoted
from .merge import concat

CHUNK = 1 << 16  # rows that a host stream reads at once


def recover_rank(sequence: DataFrame) -> DataFrame:
    """(pos, range_id, site, local_rank): the n-th call of a site takes the n-th record of its run.

    Calls are numbered within a range and site; the calls in earlier ranges are added from counts. A
    sequence that carries ranks needs neither.
    """
    if RANK in sequence.columns:
        return concat(sequence).select(POS, RANGE, SITE, RANK)
    by_both = Window.partitionBy(RANGE, SITE)
    counts = sequence.groupBy(RANGE, SITE).agg(F.count("*").alias("n"))
    earlier = Window.partitionBy(SITE).orderBy(RANGE).rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(RANGE, SITE, F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("offset"))
    placed = concat(sequence).withColumn("call", F.row_number().over(by_both.orderBy("pos_in_range")))
    return placed.join(offsets, [RANGE, SITE]).select(POS, RANGE, SITE, (F.col("offset") + F.col("call") - 1).alias(RANK))


def by_rank(sequence: DataFrame, runs: DataFrame, spec: SortSpec) -> DataFrame:
    """(pos, range_id, site, fields): runs joined with the sequence on site and rank; key columns are not read."""
    calls = recover_rank(sequence)
    records = runs.select(F.col(SITE).cast(calls.schema[SITE].dataType).alias(SITE), RANK, *spec.fields(runs))
    return calls.join(records, [SITE, RANK]).select(POS, RANGE, SITE, *spec.fields(runs))


def iter_host(calls: Iterable[int], streams: Sequence[Iterator]) -> Iterator:
    """One consumer: for each called site the next record of its stream."""
    for site in calls:
        yield next(streams[site])


def in_order(rows: DataFrame, place: str, first: int = 0, chunk: int = CHUNK) -> Iterator:
    """Rows as a stream by ascending place, a dense number from first on; chunk rows at a time are read, found by the
    files' statistics of that column, and ordered in one task. No exchange, and the driver holds one chunk."""
    while True:
        part = rows.where(F.col(place).between(first, first + chunk - 1)).coalesce(1).sortWithinPartitions(place).collect()
        yield from part
        if len(part) < chunk:
            return
        first += chunk


def host_streams(sequence: DataFrame, records: DataFrame, sites: int, ranges: int, max_rows: int | None = None) -> Iterator:
    """Records (site, local_rank, fields) in order on the driver, all or at most max_rows, without those two columns.

    The sequence is read range by range and each site's run by ranks: nothing is sorted again.
    """
    site, rank, *fields = records.columns
    calls = (r[SITE] for k in range(ranges) for r in in_order(sequence.where(F.col(RANGE) == k).select(SITE, "pos_in_range"), "pos_in_range", 1))
    kept = Row(*fields)
    streams = [(kept(*r[:-1]) for r in in_order(records.where(quoted(site) == s).select(*map(quoted, fields), quoted(rank).alias("_rank")), "_rank")) for s in range(sites)]
    return islice(iter_host(calls, streams), max_rows)
