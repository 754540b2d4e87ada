"""Warped distances side by side, and what the streams and measures find against plain forms."""

import time

import numpy as np
import pyarrow as pa
import pytest

from series_engine.functions.distance import dtw2, dtw2_pairs, envelope, envelopes, gap_table, word_bounds
from series_engine.functions.summarize import paa_batch, z_batch
from series_engine.operators import analysis as A
from series_engine.plans import metrics as M
from series_engine.plans import search as P
from series_engine.plans.index import build_index
from series_engine.streaming import streams

from .test_large_blocks import lists


@pytest.mark.parametrize("n, band", [(32, 3), (17, 0), (8, 20)])
def test_side_by_side_equals_one_by_one(n, band):
    rng = np.random.RandomState(0)
    a, b = rng.randn(200, n), rng.randn(200, n)
    want = np.array([dtw2(x, y, band) for x, y in zip(a, b)])
    assert np.allclose(dtw2_pairs(a.T.copy(), b.T.copy(), band, np.full(200, np.inf)), want, rtol=1e-12)
    limits = np.full(200, np.median(want))
    got = dtw2_pairs(a.T.copy(), b.T.copy(), band, limits)
    assert np.allclose(got[want <= limits], want[want <= limits], rtol=1e-12) and (got[want > limits] > limits[0]).all()
    for x, low, high in zip(a, *envelopes(a, band)):
        assert (low == envelope(x, band)[0]).all() and (high == envelope(x, band)[1]).all()


def test_warped_pairs_take_microseconds():
    """One by one, 20,000 of them take over ten seconds."""
    rng = np.random.RandomState(1)
    a, b = rng.randn(64, 20_000), rng.randn(64, 20_000)
    at = time.process_time()
    dtw2_pairs(a, b, 3, np.full(20_000, np.inf))
    assert time.process_time() - at < 2


@pytest.fixture(scope="module")
def given(spark):
    rng = np.random.RandomState(2)
    x = z_batch(np.cumsum(rng.randn(120, 32), axis=1))
    x[60:70] = x[:10]
    series = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "series_id long, values array<double>")
    zq = z_batch(x[:6] + 0.3 * rng.randn(6, 32))
    asked = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(zq)], "query_id long, values array<double>")
    return x, zq, asked, build_index(series, 32, w=8, leaf_capacity=10, n_chunks=4)


def test_warped_neighbours_and_unpruned(given):
    x, zq, asked, index = given
    got = sorted((r.query_id, r.rnk, r.series_id) for r in A.dtw_knn(index, asked, 3, 2).collect())
    want = []
    for i, q in enumerate(zq):
        near = sorted((round(dtw2(q, z, 2), 9), s) for s, z in enumerate(x))[:3]
        want += [(i, r + 1, s) for r, (_, s) in enumerate(near)]
    assert got == sorted(want)
    q = P.Queries(np.arange(6), zq, paa_batch(zq, 8))
    limits = P.seed(index, q, 1)[0].limits()
    words = np.frombuffer(b"".join(bytes(r.word) for r in index.summary.collect()), np.uint8).reshape(-1, 8)
    for r in M.unpruned(index, asked).collect():
        bound = word_bounds(gap_table(q.paa, 32, r["mode"], 256)[r.query_id], words)
        assert r.unpruned == (bound <= limits[r.query_id] * (1 + 1e-9) + 1e-9).sum(), r


def test_nearest_windows_of_a_task():
    """A block of queries against windows in well under the time that a pair of column expressions took."""
    rng = np.random.RandomState(3)
    x, asked = rng.rand(20_000, 32), rng.rand(2000, 32)
    x[7] = np.nan
    x[11:13] = asked[5]
    zq = z_batch(asked)
    kernel = streams._nearest_of(P.Queries(np.arange(2000) * 10, zq, paa_batch(zq, 8)), 32, 8)
    batch = pa.record_batch([pa.array(np.arange(20_000)), lists(x)], names=["series_id", "values"])
    at = time.process_time()
    (out,) = kernel([batch])
    assert time.process_time() - at < 30
    got = dict(zip(out.column("query_id").to_pylist(), zip(out.column("series_id").to_pylist(), out.column("d2").to_pylist())))
    assert len(got) == 2000 and got[50][0] == 11
    z = z_batch(np.delete(x, 7, axis=0))
    for i in range(0, 2000, 100):
        assert abs(got[10 * i][1] - ((z - zq[i]) ** 2).sum(axis=1).min()) < 1e-9


def test_monitor_writes_a_batch_once(spark, given, monkeypatch):
    """The stream's state runs once per batch, not once per job of the search."""
    x, _, asked, index = given
    ran = []
    batch = spark.createDataFrame([(u, 0, x[u].tolist()) for u in range(5)], "user_id long, offset long, values array<double>")
    counter = spark.sparkContext.accumulator(0)

    def counted(frames):
        for f in frames:
            counter.add(len(f))
            yield f

    stream = batch.mapInPandas(counted, batch.schema)
    monkeypatch.setattr(P, "BLOCK", 2)

    class Stream:
        sparkSession = spark

        @property
        def writeStream(self):
            return self

        def foreachBatch(self, f):
            ran.append(f(stream, 0))
            return self

        option = trigger = start = awaitTermination = lambda self, *a, **b: self

    got = sorted((r.user_id, r.series_id) for r in streams.monitor(Stream(), index, 1, "treequeue").collect())
    assert got == [(u, u) for u in range(5)] and counter.value == 5
