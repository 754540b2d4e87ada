"""What a task holds at once when thousands of queries ask for thousands of rows."""

import tracemalloc
from types import SimpleNamespace

import numpy as np
import pyarrow as pa
import pytest

from series_engine.functions.distance import node_bounds
from series_engine.functions.summarize import z_batch
from series_engine.operators import analysis as A
from series_engine.operators import baselines as B
from series_engine.plans import search as P
from series_engine.plans.index import build_index
from series_engine.sources.scratch import materialize


class Rows:
    """Stands for a DataFrame; gives the kernel back."""

    def __init__(self, *columns):
        self.columns = list(columns)

    def select(self, *_):
        return self

    def mapInArrow(self, kernel, _):
        return kernel


def peak_mb(run):
    tracemalloc.start()
    try:
        got = run()
        return tracemalloc.get_traced_memory()[1] / 1e6, got
    finally:
        tracemalloc.stop()


def lists(x):
    return pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * x.shape[1]), pa.array(x.ravel()))


def test_bounds_of_nodes():
    rng = np.random.RandomState(0)
    low = rng.randn(3000, 16)
    mb, bound = peak_mb(lambda: node_bounds(rng.randn(1000, 16), low, low + 0.5, 64))
    assert bound.shape == (1000, 3000) and mb < 150


def test_bounds_of_words():
    """All rows survive for all queries: no batch that comes out holds them all."""
    rng = np.random.RandomState(0)
    rows, asked = 2000, 1000
    q = P.Queries(np.arange(asked), np.zeros((asked, 64)), rng.randn(asked, 8))
    kernel = P._bounds_map(Rows("word", "asks", "pos_leaf"), q, SimpleNamespace(n=64, w=8, cardinality=256), np.full(asked, np.inf), "table", ["pos_leaf"], True)
    words = pa.array([w.tobytes() for w in rng.randint(0, 256, (rows, 8)).astype(np.uint8)], pa.binary())
    asks = lists(np.tile(np.arange(asked, dtype=np.int32), (rows, 1)))
    batch = pa.record_batch([words, asks, pa.array(np.arange(rows))], names=["word", "asks", "pos_leaf"])
    sizes = [b.num_rows for b in kernel([batch])]
    assert sum(sizes) == rows * asked and max(sizes) <= 1 << 17


def test_distances_of_asked_rows():
    rng = np.random.RandomState(1)
    z, zq = z_batch(rng.randn(3000, 32)), z_batch(rng.randn(1000, 32))
    kernel = P.measure(Rows(), zq, 3, np.full(1000, np.inf))
    batch = pa.record_batch([pa.array(np.arange(3000)), lists(z), lists(np.tile(np.arange(1000, dtype=np.int32), (3000, 1)))], names=["series_id", "z", "asks"])
    mb, out = peak_mb(lambda: list(kernel([batch, batch.slice(0, 0)])))
    assert mb < 60 and sum(b.num_rows for b in out) == 3000
    got = {}
    for b in out:
        for i, s in zip(b.column("qi").to_pylist(), b.column("series_id").to_pylist()):
            got.setdefault(i, set()).add(s)
    want = np.argsort(((zq[:, None] - z[None]) ** 2).sum(axis=2), axis=1)[:, :3]
    assert all(got[i] == set(want[i].tolist()) for i in range(1000))


@pytest.mark.parametrize("method", P.METHODS)
def test_one_pass_where_little_is_pruned(spark, monkeypatch, method):
    """No queue, map or list of survivors is written; the answers are those of brute force, ties by smaller id."""
    rng = np.random.RandomState(2)
    x = np.cumsum(rng.randn(80, 32), axis=1)
    x[50:60] = x[:10]
    series = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "series_id long, values array<double>")
    asked = spark.createDataFrame([(i, (v + 0.3 * rng.randn(32)).tolist()) for i, v in enumerate(x[:9])], "query_id long, values array<double>")
    index = build_index(series, 32, w=8, leaf_capacity=10, n_chunks=4)
    written = []
    monkeypatch.setattr(P, "DENSE", 0)
    monkeypatch.setattr(P, "materialize", lambda df, name, *rest: written.append(name) or materialize(df, name, *rest))
    rows = lambda df: sorted((r.query_id, r.rnk, r.series_id, round(r.distance, 9)) for r in df.collect())
    want = rows(B.brute_force(series, asked, 4))
    run = P.search(index, asked, 4, method, stats=True)
    assert rows(run.result) == want and set(written) == {"nearest"}
    assert (run.counters["survivors"] <= run.counters["lbd"]).all() and (run.counters["leaves_inserted"] > 0).all()
    near = {(r.query_id, r.series_id) for r in A.range_search(index, asked, 5.0).collect()}
    assert near == {(r.query_id, r.series_id) for r in B.brute_force(series, asked, 80).where("distance <= 5").collect()}
    monkeypatch.setattr(P, "BLOCK", 4)
    assert rows(P.search(index, asked, 4, method).result) == want == rows(P.bitmap_scan(index, asked, 4, parts=2).result)
