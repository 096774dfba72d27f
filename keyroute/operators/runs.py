"""Site runs: each site's rows, sorted, with dense ranks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.materialise import materialise
from ..spec import RANK, SITE, SortSpec

ROW_BITS = 33  # low bits of Spark's generated ids number the rows of a partition


def local_sort(df: DataFrame, spec: SortSpec, sites: int, path: str | None = None) -> DataFrame:
    """Sort the rows of each site and write them: (site, local_rank, keys, fields).

    Rows go to the partition of their site's number, so one shuffle serves sort and rank. The rank is
    the position in that partition and is final once written.
    """
    rows = spec.select(df, SITE).repartitionById(sites, SITE).sortWithinPartitions(*spec.order(), *spec.tie_order())
    rank = F.monotonically_increasing_id().bitwiseAND((1 << ROW_BITS) - 1)
    ranked = rows.select(SITE, rank.alias(RANK), *[c for c in rows.columns if c != SITE])
    return materialise(ranked, "runs", path)


def key_file(runs: DataFrame, spec: SortSpec) -> DataFrame:
    """A narrow copy of the runs for the merge phase."""
    return materialise(runs.select(SITE, RANK, *spec.names), "keys")
