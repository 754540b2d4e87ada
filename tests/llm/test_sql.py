"""Operators with a DuckDB form give its rows."""

import duckdb
import pytest

from series_engine.llm.queries import ORACLES, QUERIES


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_equal_rows(spark, sf001, name):
    db = duckdb.connect()
    for t in ("embeddings", "pages"):
        db.execute(f"create view {t} as select * from '{sf001}/{t}.parquet'")
    want = db.execute(ORACLES[name])
    columns = [c[0] for c in want.description]
    got = QUERIES[name](spark, sf001)
    assert sorted(got.columns) == sorted(columns)
    assert sorted(map(tuple, got.select(columns).collect())) == sorted(want.fetchall())
