"""Scans: Parquet tables, files of a declared schema, keys only, one site only, literal rows."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..spec import SITE, SortSpec


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, fmt: str, path: str, schema: T.StructType | str, **options: str) -> DataFrame:
    """A file of csv, json, orc or text; the schema is given, never inferred."""
    return spark.read.schema(schema).options(**options).format(fmt).load(path)


def keys_only(runs: DataFrame, spec: SortSpec) -> DataFrame:
    """Site, rank and keys of runs; the scan reads no other column."""
    return runs.select(SITE, "local_rank", *spec.names)


def by_site(spark: SparkSession, path: str, site: int) -> DataFrame:
    """One site's rows of a table written by site; other folders are not opened."""
    return spark.read.parquet(path).where(F.col(SITE) == site)


def literal(spark: SparkSession, rows: Iterable[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(list(rows), schema)
