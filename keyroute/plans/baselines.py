"""The sorts to compare with. Each returns (pos, fields) in the order (keys, site, ties)."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from ..operators import boundaries as bounds
from ..operators import routing, runs, sites
from ..sources.materialise import materialise
from ..spec import POS, RANGE, RANK, SITE, SiteSpec, SortSpec, keeps_names
from .order import numbered, with_positions


def _placed(df: DataFrame, spec: SortSpec, at: SiteSpec) -> DataFrame:
    return spec.select(sites.assign(df, at), SITE)


@keeps_names
def single_sorter(df: DataFrame, spec: SortSpec, at: SiteSpec) -> DataFrame:
    """All sites ship their records to one site, which sorts everything."""
    rows = _placed(df, spec, at)
    one = rows.repartitionById(1, F.lit(0)).sortWithinPartitions(*spec.order(), SITE, *spec.tie_order())
    return with_positions(one.select(*spec.fields(rows)))


@keeps_names
def single_merger(df: DataFrame, spec: SortSpec, at: SiteSpec) -> DataFrame:
    """Sites sort; one site merges all runs (Spark's sort takes presorted stretches as they are)."""
    sorted_runs = runs.local_sort(sites.assign(df, at), spec, at.sites)
    one = sorted_runs.repartitionById(1, F.lit(0)).sortWithinPartitions(*spec.order(), SITE, RANK)
    return with_positions(one.select(*spec.fields(sorted_runs)))


@keeps_names
def merge_tree(df: DataFrame, spec: SortSpec, at: SiteSpec, fan_in: int = 2) -> DataFrame:
    """Sites sort; neighbours merge level by level. All records move at each level; each level is written."""
    level = runs.local_sort(sites.assign(df, at), spec, at.sites)
    fields, left, width = spec.fields(level), at.sites, 1
    while left > 1:
        left, width = -(-left // fan_in), width * fan_in
        owner = F.floor(F.col(SITE) / width).cast("int")
        merged = level.repartitionById(left, owner).sortWithinPartitions(*spec.order(), SITE, RANK)
        level = merged if left == 1 else materialise(merged, "level")
    return with_positions(level.select(*fields))


@keeps_names
def range_exchange(df: DataFrame, spec: SortSpec, at: SiteSpec, ranges: int | None = None) -> DataFrame:
    """Sites ship whole unsorted records to the owners of ranges, which sort them."""
    rows, n = _placed(df, spec, at), ranges or at.sites
    b = bounds.equi_depth(bounds.bounded_sample(rows.select(SITE, *spec.names), n).withColumn("weight", F.lit(1).cast("long")), spec, n)
    owned = rows.withColumn(RANGE, routing.range_of(b)).repartitionById(n, RANGE).sortWithinPartitions(*spec.order(), SITE, *spec.tie_order())
    return with_positions(owned.select(*spec.fields(rows)))


def drain(ordered: DataFrame, max_rows: int | None = None) -> Iterator[Row]:
    """The serial return of a range exchange: in order of position, one partition after another."""
    rows = ordered.orderBy(POS)
    return (rows if max_rows is None else rows.limit(max_rows)).toLocalIterator()


@keeps_names
def native(df: DataFrame, spec: SortSpec, at: SiteSpec) -> DataFrame:
    """Spark's own sort: range partitions by sampling, then local sorts."""
    rows = _placed(df, spec, at)
    order = [*spec.order(), F.col(SITE).asc(), *spec.tie_order()]
    return numbered(rows, order).select("pos", *spec.fields(rows))
