"""Queries that made their data up read a given table, and agree with their DuckDB forms."""

import os

import duckdb
import pytest

import __spark_entry__ as entry


@pytest.mark.parametrize("name", ["breakpoint_error_table", "random_walk_points", "join_interval_leaf"])
def test_reads_a_given_table(spark, sf, name):
    got = entry.queries()[name](spark, sf)
    assert got.inputFiles()
    con = duckdb.connect()
    path = f"{sf}/embeddings.parquet"
    con.execute(f"CREATE VIEW embeddings AS SELECT * FROM read_parquet('{path}/*.parquet')" if os.path.isdir(path) else f"CREATE VIEW embeddings AS SELECT * FROM read_parquet('{path}')")
    want = con.execute(entry.oracle_sql()[name])
    assert [c[0] for c in want.description] == got.columns
    assert sorted(map(tuple, got.collect())) == sorted(want.fetchall())
    if name == "join_interval_leaf":
        assert "Range (" not in got._jdf.queryExecution().executedPlan().toString()
