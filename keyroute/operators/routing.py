"""Sending keys to the owners of their ranges."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..spec import RANGE, RANK, SITE, SortSpec
from . import boundaries as bounds
from .boundaries import Boundaries, tree

TREE_CUTS = 256  # beyond, generated code would pass the JVM's method limit


def range_of(b: Boundaries) -> Column:
    """The range of a row with b's key columns."""
    if len(b.cuts) <= TREE_CUTS:
        return tree(b).cast("int")
    return search(b) if searchable(b) else bounds.search(b).cast("int")


def searchable(b: Boundaries) -> bool:
    """One ascending numeric key without null cuts, so that sorted search applies."""
    if len(b.spec.names) != 1 or b.split or not b.spec.directions[0][0]:
        return False
    name = b.spec.names[0]
    return isinstance(b.schema[name].dataType, T.NumericType) and not isinstance(b.schema[name].dataType, T.DecimalType) and all(c[0] is not None for c in b.cuts)


def search(b: Boundaries) -> Column:
    """The range by binary search over all cuts, in Arrow batches. Nulls go by their flag: pandas shows them as NaN."""
    cuts, nulls = np.array([c[0] for c in b.cuts]), 0 if b.spec.directions[0][1] else len(b.cuts)

    @F.pandas_udf("int")
    def find(keys: pd.Series, missing: pd.Series) -> pd.Series:
        at = np.searchsorted(cuts, keys.to_numpy(), "left")  # NaN is behind all numbers
        return pd.Series(np.where(missing, nulls, at).astype(np.int32))

    key = F.col(b.spec.names[0])
    return find(F.coalesce(key, F.lit(0).cast(b.schema[0].dataType)), key.isNull())


def route_keys(runs: DataFrame, spec: SortSpec, b: Boundaries, carry_rank: bool = True) -> DataFrame:
    """(range_id, keys, site[, local_rank]): the only rows of the all-to-all exchange. The scan reads key columns alone."""
    cols = [SITE, *([RANK] if carry_rank or b.split else []), *spec.names]
    return runs.select(*cols).withColumn(RANGE, range_of(b)).select(RANGE, *spec.names, SITE, *([RANK] if carry_rank else []))


def route_records(runs: DataFrame, b: Boundaries) -> DataFrame:
    """Whole records with their range."""
    return runs.withColumn(RANGE, range_of(b))


def eos_counts(routed: DataFrame) -> DataFrame:
    """(site, range_id, n): where each site's stream to an owner ends."""
    return routed.groupBy(SITE, RANGE).agg(F.count("*").alias("n"))
