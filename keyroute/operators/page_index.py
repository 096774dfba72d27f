"""Logical pages of runs: their edges, and where a range begins."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..spec import RANK, SITE, SortSpec


def rows_per_page(page_bytes: int, record_bytes: int) -> int:
    return max(1, page_bytes // record_bytes)


def build(runs: DataFrame, spec: SortSpec, page_rows: int) -> DataFrame:
    """(site, page_no, low, high, first_rank, n_rows): keys of a page's first and last row as structs.

    Rows of a page are found by rank, and a page's edges by least and greatest rank: keys are not compared.
    """
    keys = F.struct(*spec.names)
    page = F.floor(F.col(RANK) / page_rows).cast("long")
    return runs.groupBy(SITE, page.alias("page_no")).agg(
        F.min_by(keys, RANK).alias("low"), F.max_by(keys, RANK).alias("high"), F.min(RANK).alias("first_rank"), F.count("*").alias("n_rows")
    )


def seek(index: DataFrame, spec: SortSpec, cut: Column) -> DataFrame:
    """For each site the first page that may hold a key behind cut (a condition on the page's high key)."""
    by_site = Window.partitionBy(SITE).orderBy("page_no")
    return index.where(cut).withColumn("n", F.row_number().over(by_site)).where("n = 1").drop("n")
