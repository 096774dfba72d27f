"""Samples of the runs' keys, as (site, keys, weight)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import RANK, SITE, SortSpec


def page_edges(index: DataFrame, spec: SortSpec, edge: str = "high") -> DataFrame:
    """The first (low) or last (high) key of each page, the last page too; weight is the page's rows."""
    return index.select(SITE, *[F.col(f"{edge}.{k}").alias(k) for k in spec.names], F.col("n_rows").alias("weight"))


def staggered(runs: DataFrame, spec: SortSpec, page_rows: int, sites: int) -> DataFrame:
    """Every page_rows-th row, shifted from site to site so that sites with equal keys do not sample in step.

    A site with fewer rows than a page gives its last row.
    """
    shift = F.floor(F.col(SITE) * page_rows / sites)
    last = runs.groupBy(SITE).agg(F.max(RANK).alias("last"))
    at = F.pmod(F.col(RANK) + shift, F.lit(page_rows)) == page_rows - 1
    short = (F.col("last") < page_rows - 1) & (F.col(RANK) == F.col("last"))
    return runs.select(SITE, RANK, *spec.names).join(F.broadcast(last), SITE).where(at | short).select(SITE, *spec.names, F.lit(page_rows).cast("long").alias("weight"))


def every_kth(runs: DataFrame, spec: SortSpec, k: int) -> DataFrame:
    return runs.where(F.pmod(F.col(RANK), F.lit(k)) == k - 1).select(SITE, *spec.names, F.lit(k).cast("long").alias("weight"))


def bernoulli(runs: DataFrame, spec: SortSpec, fraction: float, seed: int = 1) -> DataFrame:
    return runs.select(SITE, *spec.names).sample(fraction=fraction, seed=seed).withColumn("weight", F.lit(round(1 / fraction)).cast("long"))


def reservoir(runs: DataFrame, spec: SortSpec, k: int, seed: int = 1) -> DataFrame:
    """k rows of each site, chosen by the smallest of seeded hashes: the same rows whatever the partitions."""
    chosen = F.struct(F.xxhash64(F.lit(seed), F.col(SITE), F.col(RANK)).alias("h"), *spec.names)
    if k < 1:
        raise ValueError("a reservoir holds one row at least")
    lists = _smallest(runs, chosen, k)
    return lists.select(SITE, F.explode("a").alias("s"), F.greatest(F.floor(F.col("n") / k), F.lit(1)).cast("long").alias("weight")).select(SITE, *[F.col(f"s.{c}").alias(c) for c in spec.names], "weight")


def _smallest(runs: DataFrame, chosen, k: int) -> DataFrame:
    """The k smallest values of each site. A cut on the hash that keeps about 4k rows of a site comes first."""
    counts = runs.groupBy(SITE).agg(F.count("*").alias("n"))
    rows = runs.select(SITE, chosen.alias("c")).join(F.broadcast(counts), SITE)
    share = (F.col("c.h") / F.lit(2.0**64) + F.lit(0.5)) <= F.greatest(F.lit(4.0) * k / F.col("n"), F.lit(64.0) / F.col("n"))
    return rows.where(share).groupBy(SITE).agg(F.first("n").alias("n"), F.slice(F.array_sort(F.collect_list("c")), 1, k).alias("a"))


def quantile_sketch(runs: DataFrame, spec: SortSpec, k: int, accuracy: int = 10_000) -> DataFrame:
    """k approximate quantiles of each site's first key, which must be a number or a time."""
    at = [(i + 1) / k for i in range(k)]
    q = F.percentile_approx(spec.names[0], F.array(*map(F.lit, at)), accuracy)
    return runs.groupBy(SITE).agg(F.count("*").alias("n"), q.alias("q")).select(SITE, F.explode("q").alias(spec.names[0]), F.greatest(F.floor(F.col("n") / k), F.lit(1)).cast("long").alias("weight"))
