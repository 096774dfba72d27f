"""The record-routed sort: as the key-routed one, but whole records go to the owners of ranges."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..operators import routing
from ..spec import RANGE, RANK, SITE, SiteSpec, SortSpec, keeps_names
from . import krs
from .order import with_positions


@keeps_names
def sort(df: DataFrame, spec: SortSpec, sites: SiteSpec, ranges: int | None = None, **options) -> DataFrame:
    """(pos, fields). One exchange of records; owners hold their range in order."""
    plan = krs.sort(df, spec, sites, ranges, **options)
    rows = routing.route_records(plan.runs, plan.boundaries)
    owned = rows.repartitionById(plan.ranges, RANGE).sortWithinPartitions(*spec.order(), SITE, RANK)
    return with_positions(owned.select(*spec.fields(plan.runs)), "records")
