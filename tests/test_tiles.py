"""Tiles of points against a block of queries: nothing near is lost, and what a task holds stays small."""

import pickle
from types import SimpleNamespace

import numpy as np
import pyarrow as pa
import pytest
from pyspark import cloudpickle

from series_engine.functions.distance import node_bounds
from series_engine.functions.summarize import paa_batch, z_batch
from series_engine.plans import search as P
from series_engine.plans.index import build_index
from series_engine.plans.queues import leaf_bounds, pairs_of_leaves
from series_engine.plans.tiles import Held

from .test_large_blocks import Rows, lists, peak_mb


@pytest.mark.parametrize("scale, share", [(1.0, 0.001), (1.0, 0.3), (100.0, 0.01)])
def test_pairs_within_are_found(scale, share):
    rng = np.random.RandomState(0)
    z, zq = scale * z_batch(np.cumsum(rng.randn(700, 64), axis=1)), scale * z_batch(np.cumsum(rng.randn(600, 64), axis=1))
    z[5], z[6] = zq[3], zq[3]
    d2 = ((zq[:, None] - z[None]) ** 2).sum(axis=2)
    upto = np.quantile(d2, share, axis=1)
    counts = np.zeros(600, int)
    got = {(a, b) for i, j, _ in Held(zq, paa_batch(zq, 8), 64, 8).near(z, upto, counts) for a, b in zip(i.tolist(), j.tolist())}
    assert got == set(zip(*(x.tolist() for x in np.nonzero(d2 <= upto[:, None]))))
    assert (counts >= (d2 <= upto[:, None]).sum(axis=1)).all()


def test_infinite_limits_come_down():
    rng = np.random.RandomState(1)
    z, zq = z_batch(rng.randn(300, 32)), z_batch(rng.randn(50, 32))
    upto = np.full(50, np.inf)
    Held(zq, paa_batch(zq, 8), 32, 8).tighten(z, upto, 3)
    third = np.sort(((zq[:, None] - z[None]) ** 2).sum(axis=2), axis=1)[:, 2]
    assert (upto >= third).all() and (upto < third + 0.1).all()


def test_a_block_of_queries_stays_small():
    """Neither a task's closure nor its pass holds a gap table per query."""
    rng = np.random.RandomState(2)
    z, zq = z_batch(rng.randn(4000, 64)), z_batch(rng.randn(4096, 64))
    q = P.Queries(np.arange(4096), zq, paa_batch(zq, 16))
    m = SimpleNamespace(meta=SimpleNamespace(n=64, w=16, cardinality=256, encoder="table"))
    for mode in ("table", "cubic_raw"):
        kernel = P.measure_dense(m, Rows(), q, 3, np.full(4096, 40.0), mode)
        assert len(cloudpickle.dumps(kernel, pickle.HIGHEST_PROTOCOL)) < 20e6
    kernel = P.measure_dense(m, Rows(), q, 3, np.full(4096, np.inf), "table")
    mb, out = peak_mb(lambda: list(kernel([pa.record_batch([pa.array(np.arange(4000)), lists(z)], names=["series_id", "z"])])))
    got = {}
    for i, s in zip(out[0].column("qi").to_pylist(), out[0].column("series_id").to_pylist()):
        got.setdefault(i, set()).add(s)
    assert mb < 120
    for i in range(0, 4096, 500):
        assert got[i] == set(np.argsort(((zq[i] - z) ** 2).sum(axis=1))[:3].tolist())


def test_leaves_are_counted_and_chosen_in_tasks(spark):
    rng = np.random.RandomState(3)
    series = spark.createDataFrame([(i, np.cumsum(rng.randn(32)).tolist()) for i in range(300)], "series_id long, values array<double>")
    index = build_index(series, 32, w=8, leaf_capacity=10, n_chunks=4)
    zq = z_batch(np.cumsum(rng.randn(20, 32), axis=1))
    q, limits = P.Queries(np.arange(20), zq, paa_batch(zq, 8)), np.full(20, 12.0)
    every = leaf_bounds(index, q, np.full(20, np.inf)).collect()
    near = leaf_bounds(index, q, limits).collect()
    assert pairs_of_leaves(index, q, limits) == sum(r.series for r in near)
    nearest = {(r.qi, r.leaf) for r in leaf_bounds(index, q, limits, least=3).collect()}
    for i in range(20):
        first = sorted((r.lbd2, r.leaf) for r in every if r.qi == i)[:3]
        assert {(i, leaf) for _, leaf in first} <= nearest
    chunks = {(r.qi, r.chunk_id) for r in P.active_chunks(index, q, limits).collect()}
    asked = P.chunks_asked(index, q, limits)
    assert chunks == {(i, c) for c, i in zip(*(x.tolist() for x in np.nonzero(asked)))}
    assert node_bounds(q.paa, np.zeros((2, 8)), np.zeros((2, 8)), 32).shape == (20, 2)


def test_many_queries_take_one_pass(spark, monkeypatch):
    """No seed, no list of leaves: nothing is written, and the answers are those of brute force, ties by smaller id."""
    rng = np.random.RandomState(4)
    x = np.cumsum(rng.randn(90, 32), axis=1)
    x[50:60] = x[:10]
    series = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "series_id long, values array<double>")
    asked = spark.createDataFrame([(i, (v + 0.3 * rng.randn(32)).tolist()) for i, v in enumerate(x[:9])], "query_id long, values array<double>")
    index = build_index(series, 32, w=8, leaf_capacity=10, n_chunks=4)
    written = []
    monkeypatch.setattr(P, "ASKS", 3)
    monkeypatch.setattr(P, "seed", lambda *_: written.append("seed"))
    monkeypatch.setattr(P, "materialize", lambda df, name, *_: written.append(name))
    got = sorted((r.query_id, r.rnk, r.series_id) for r in P.search(index, asked, 4, "hybrid").result.collect())
    z, zq = z_batch(x), z_batch(np.array([r["values"] for r in asked.orderBy("query_id").collect()]))
    want = [(i, r + 1, s) for i, q in enumerate(zq) for r, (_, s) in enumerate(sorted((round(((q - v) ** 2).sum(), 9), s) for s, v in enumerate(z))[:4])]
    assert got == sorted(want) and not written
