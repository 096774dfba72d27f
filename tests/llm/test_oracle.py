"""Queries that SQL expresses, against DuckDB."""

import duckdb
import pytest

from keyroute.llm.queries import ORACLE_SQL, QUERIES


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_query(spark, small, name):
    c = duckdb.connect()
    for t in ("documents", "benchmark"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{small}/{t}.parquet')")
    cursor = c.execute(ORACLE_SQL[name])
    names = [d[0] for d in cursor.description]
    want = sorted(map(str, (dict(sorted(zip(names, r, strict=True))) for r in cursor.fetchall())))
    assert sorted(str(dict(sorted(r.asDict().items()))) for r in QUERIES[name](spark, small).collect()) == want
