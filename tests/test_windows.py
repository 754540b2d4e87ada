"""Windows of long series: slid in the tasks, never written as rows for many queries; the answers are those of brute force."""

from pathlib import Path
from types import SimpleNamespace

import numpy as np
import pytest

from series_engine import catalog
from series_engine.functions.summarize import paa_batch, z_batch
from series_engine.operators import analysis as A
from series_engine.operators import baselines as B
from series_engine.plans import search as P
from series_engine.plans import windows as W
from series_engine.plans.tiles import Held
from series_engine.sources import collections as C
from series_engine.sources.scratch import materialize, scratch_root

N = 16


@pytest.fixture(scope="module")
def points(spark):
    """Sources of one point, of just a window, of just a stretch, of several; one goes twice the same way, one stands still."""
    rng = np.random.RandomState(0)
    walks = {k: np.cumsum(rng.randn(size)).tolist() for k, size in ((1, 1), (2, N - 1), (3, N), (4, 39), (5, 40), (6, 41), (7, 200))}
    walks[8], walks[9] = walks[7][:60] * 2, [2.0] * 30
    rows = [(k, t, v) for k, walk in walks.items() for t, v in enumerate(walk)]
    return spark.createDataFrame([rows[i] for i in rng.permutation(len(rows))], "key int, at int, value double")


@pytest.mark.parametrize("stretch, stride, every", [(4096, 1, 1), (24, 1, 1), (24, 3, 5), (1, 1, 7)])
def test_stretches_hold_all_windows(points, monkeypatch, stretch, stride, every):
    monkeypatch.setattr(C, "STRETCH", stretch)
    cut = C.cut_series(points, "key", ["at"], "value", N)
    rows = lambda df: sorted((r.source, r.offset, r.series_id, tuple(r.values)) for r in df.select("source", "offset", "series_id", "values").collect())
    want = rows(C.sliding_windows(points, "key", ["at"], "value", N, stride).where(f"series_id % {every} = 0"))
    assert rows(C.windows(cut, N, stride, every)) == want
    assert sum(len(r.points) for r in cut.collect()) < 2.1 * points.count()


def test_slid_batches_stay_small(points):
    cut = C.cut_series(points, "key", ["at"], "value", N).toArrow().to_batches()
    sizes = [x.size for _, _, _, x in C.slide(cut, N, most=10 * N)]
    assert max(sizes) <= 10 * N and sum(sizes) == N * sum(len(x) for _, _, _, x in C.slide(cut, N))


def test_points_that_are_null_are_refused(spark):
    cut = C.cut_series(spark.createDataFrame([(1, t, None if t == 3 else 1.0) for t in range(N)], "key int, at int, value double"), "key", ["at"], "value", N)
    with pytest.raises(ValueError, match="null"):
        list(C.slide(cut.toArrow().to_batches(), N))


@pytest.mark.parametrize("seeded, stride", [(0, 1), (0, 3), (1 << 40, 1)])
def test_many_queries_write_no_windows(spark, points, monkeypatch, seeded, stride):
    monkeypatch.setattr(C, "STRETCH", 24)
    series = C.sliding_windows(points, "key", ["at"], "value", N, stride).select("series_id", "values")
    asked = materialize(C.noisy_members(series, 2, 0.05), "test-asked")
    key = lambda df: sorted((r.query_id, r.rnk, r.series_id, round(r.distance, 6)) for r in df.collect())
    want = key(B.brute_force(series, asked, 3))
    written = []
    wrap = lambda df, name, *rest: written.append(name) or materialize(df, name, *rest)
    for module in (A, W):
        monkeypatch.setattr(module, "materialize", wrap)
    for name, value in (("MOST", 20), ("ROWS", 5), ("SEEDED", seeded), ("TASK_POINTS", 100)):
        monkeypatch.setattr(W, name, value)
    monkeypatch.setattr(P, "ASKS", 10)
    cut = materialize(C.cut_series(points, "key", ["at"], "value", N), "test-stretches")
    assert asked.count() > 20 and key(A.knn_windows(cut, asked, N, 4, 3, stride)) == want
    assert set(written) == {"asked", "nearest"} and written.count("nearest") > 1
    assert key(A.knn_windows(cut, asked.where("query_id < 5000000"), N, 4, 3, stride, leaf_capacity=5)) == [x for x in want if x[0] < 5_000_000]


def test_subsequences_know_their_place(spark, points, monkeypatch):
    """Source and offset are those of the windows; the same with an index and without."""
    monkeypatch.setattr(C, "STRETCH", 24)
    series = C.sliding_windows(points, "key", ["at"], "value", N)
    asked = C.noisy_members(series, 20, 0.05)
    found = lambda **o: sorted((r.query_id, r.rnk, r.source, r.offset, round(r.distance, 6)) for r in A.subsequence_search(points, "key", ["at"], "value", asked, N, 4, 2, leaf_capacity=5, **o).collect())
    indexed, apart = found(), found(exclusion=3)
    place = {r.series_id: (r.source, r.offset) for r in series.collect()}
    assert indexed == sorted((r.query_id, r.rnk, *place[r.series_id], round(r.distance, 6)) for r in B.brute_force(series, asked, 2).collect())
    monkeypatch.setattr(P, "ASKS", 1)
    assert found() == indexed and found(exclusion=3) == apart


def test_supplier_walk_writes_little(spark, sf001):
    """34,500 windows of 256 points are 70 MB as rows."""
    root = Path(scratch_root(spark).removeprefix("file://"))
    before = {p for p in root.rglob("*.parquet")}
    assert catalog.QUERIES["knn_supplier_walk"](spark, sf001).count() == 1194
    assert sum(p.stat().st_size for p in set(root.rglob("*.parquet")) - before if p.is_file()) < 4e6


def test_tiles_that_reach():
    rng = np.random.RandomState(1)
    walk = np.cumsum(rng.randn(193))
    z, zq = z_batch(np.lib.stride_tricks.sliding_window_view(walk, 64)), z_batch(np.cumsum(rng.randn(90, 64), axis=1))
    d2 = ((zq[:, None] - z[None]) ** 2).sum(axis=2)
    for upto in (np.quantile(d2, 0.02, axis=1), np.zeros(90), np.full(90, np.inf), d2.min(axis=1)):
        reaching = Held(zq, paa_batch(zq, 8), 64, 8).reaching(paa_batch(z, 8), upto, 9)
        i, j = np.nonzero(d2 <= upto[:, None])
        assert reaching.shape == (15, 90) and reaching[j // 9, i].all()
        assert np.isinf(upto).any() or not reaching.all()


def test_nearest_of_pairs():
    """Ties by smaller id, limits that only fall, nothing beyond them, queries without rows."""
    rng = np.random.RandomState(2)
    near, pairs = P.Nearest(3, np.array([np.inf, np.inf, 0.3, np.inf])), []
    for _ in range(5):
        i, ids, d2 = rng.randint(0, 3, 40), rng.permutation(10_000)[:40], np.round(rng.rand(40), 1)
        before = near.upto.copy()
        near.take_pairs(i, ids, d2)
        assert (near.upto <= before).all()
        pairs += zip(i.tolist(), d2.tolist(), ids.tolist())
    out = near.batch().to_pydict()
    want = {(q, d, s) for q in range(3) for _, d, s in sorted(p for p in pairs if p[0] == q and (q != 2 or p[1] <= 0.3))[:3]}
    assert set(zip(out["qi"], out["d2"], out["series_id"])) == want


def test_seed_gives_distances_of_windows(spark, points):
    series = C.sliding_windows(points, "key", ["at"], "value", N)
    asked = C.noisy_members(series, 20, 0.05).toPandas()
    z = z_batch(np.array(asked["values"].tolist()))
    q = P.Queries(asked["query_id"].to_numpy(), z, paa_batch(z, 4))
    limits = W.seed_windows(C.cut_series(points, "key", ["at"], "value", N), SimpleNamespace(value=q), N, 4, 3, 1)
    x = z_batch(np.array([r["values"] for r in series.collect()]))
    d2 = np.sort(((z[:, None] - x[None]) ** 2).sum(axis=2), axis=1)
    assert (limits >= d2[:, 2] - 1e-9).all() and np.median(limits / np.median(d2, axis=1)) < 0.5
