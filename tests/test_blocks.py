"""More queries than one block holds."""

import numpy as np
import pytest

from series_engine.operators import analysis as A
from series_engine.operators import baselines as B
from series_engine.plans import search as P
from series_engine.plans.index import build_index


def rows(df):
    return sorted((r.query_id, r.rnk, r.series_id, round(r.distance, 9)) for r in df.collect())


@pytest.fixture(scope="module")
def given(spark):
    rng = np.random.RandomState(0)
    walks = lambda n: [(i, np.cumsum(rng.randn(32)).tolist()) for i in range(n)]
    series = spark.createDataFrame(walks(60), "series_id long, values array<double>")
    return series, build_index(series, 32, w=8, leaf_capacity=10, n_chunks=4), spark.createDataFrame(walks(7), "query_id long, values array<double>")


def test_blocks_equal_brute_force(given, monkeypatch):
    series, index, asked = given
    monkeypatch.setattr(P, "BLOCK", 3)
    want = rows(B.brute_force(series, asked, 2))
    run = P.search(index, asked, 2, "sorted_pruned")
    assert rows(run.result) == want == rows(P.bitmap_scan(index, asked, 2).result)
    assert all(len(v) == 7 for v in run.counters.values())
    near = {(r.query_id, r.series_id) for r in A.range_search(index, asked, 5.0).collect()}
    assert near == {(r.query_id, r.series_id) for r in B.brute_force(series, asked, 60).where("distance <= 5").collect()}
    warped = rows(A.dtw_knn(index, asked, 1, 2))
    monkeypatch.setattr(P, "BLOCK", 4096)
    assert len(warped) == 7 and warped == rows(A.dtw_knn(index, asked, 1, 2))


def test_more_than_4096_queries(spark, given):
    _, index, asked = given
    one = asked.where("query_id = 0").first()["values"]
    many = spark.createDataFrame([(i, one) for i in range(4100)], "query_id long, values array<double>")
    blocks = list(P.Queries.blocks(many, 32, 8, True))
    assert [len(b) for b in blocks] == [4096, 4] and np.concatenate([b.ids for b in blocks]).tolist() == list(range(4100))
