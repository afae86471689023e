"""Queries with SQL against DuckDB on the given tables."""

import duckdb
import pytest

from subsetsum.llm.queries import oracle_sql, queries

TABLES = ("documents", "embeddings", "pages", "conversations")


@pytest.mark.parametrize("name", sorted(oracle_sql()))
def test_query_equals_sql(spark, sf_dir, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    want = con.sql(oracle_sql()[name])
    got = queries()[name](spark, sf_dir)
    assert sorted(got.columns) == sorted(want.columns)
    order = sorted(got.columns)
    rows = sorted((tuple(r[c] for c in order) for r in got.collect()), key=str)
    assert rows == sorted(want.project(", ".join(order)).fetchall(), key=str)
