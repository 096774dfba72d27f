"""Where an ordered result goes."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..spec import POS, RANGE, SITE


def write_ordered(result: DataFrame, path: str, ranges: int) -> None:
    """One folder for each range, rows in order within: ranges in order give the whole order."""
    rows = result.repartitionById(ranges, RANGE).sortWithinPartitions(RANGE, POS)
    rows.write.partitionBy(RANGE).parquet(path)


def write_virtual(plan, path: str) -> None:
    """Runs, pull sequence and counts: the order without moving a record."""
    plan.runs.write.partitionBy(SITE).parquet(f"{path}/runs")
    plan.sequence.write.partitionBy(RANGE).parquet(f"{path}/sequence")
    plan.eos.write.parquet(f"{path}/counts")


def write_single(result: DataFrame, path: str, fmt: str = "csv", max_rows: int = 1_000_000) -> None:
    """A single ordered file, refused beyond max_rows."""
    if result.limit(max_rows + 1).count() > max_rows:
        raise ValueError(f"more than {max_rows} rows for one file; use write_ordered")
    result.coalesce(1).sortWithinPartitions(POS).write.format(fmt).options(header="true").save(path)


def noop(df: DataFrame) -> None:
    """Compute all rows and keep none."""
    df.write.format("noop").mode("overwrite").save()
