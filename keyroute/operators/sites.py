"""Placing rows on sites."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..spec import SITE, SiteSpec


def assign(df: DataFrame, spec: SiteSpec) -> DataFrame:
    """df with its site column.

    expr: the given column; hash: hash of all columns; natural: the partition a row is read in, modulo
    the sites; round_robin and skewed: by row number in the given order, where skewed gives site 0
    spec.skew rows for each one of another site.
    """
    if spec.expr is not None:
        site: Column = spec.expr
    elif spec.mode == "hash":
        site = F.pmod(F.xxhash64(*df.columns), F.lit(spec.sites))
    elif spec.mode == "natural":
        site = F.pmod(F.spark_partition_id(), F.lit(spec.sites))
    elif spec.mode in ("round_robin", "skewed"):
        from ..plans.order import numbered

        skew = spec.skew if spec.mode == "skewed" else 1
        at = F.pmod(F.col("pos") - 1, F.lit(skew + spec.sites - 1))
        df = numbered(df, [F.col(c) for c in spec.order])
        return df.withColumn(SITE, F.greatest(at - (skew - 1), F.lit(0)).cast("int")).drop("pos")
    else:
        raise ValueError(f"no mode {spec.mode}")
    return df.withColumn(SITE, site.cast("int"))


def node_loads(placed: DataFrame, spec: SiteSpec) -> DataFrame:
    """(node, n_sites, n_rows): what the sites of one machine, numbered in turn, hold together."""
    return placed.groupBy(F.floor(F.col(SITE) / spec.per_node).cast("int").alias("node")).agg(F.countDistinct(SITE).alias("n_sites"), F.count("*").alias("n_rows"))
