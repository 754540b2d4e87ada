"""Plans of the search: points read only where survivors stand, chunk progress, queues, descent; unclean series."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from series_engine.operators.joins import asof_join, interval_join
from series_engine.plans import metrics as M
from series_engine.plans import search as P
from series_engine.plans.index import build_index
from series_engine.plans.queues import fill_queues, leaf_bounds
from series_engine.sources import collections as C


@pytest.fixture(scope="module")
def walk(spark):
    return build_index(C.walks(spark, 30_000, 64), 64, w=8, leaf_capacity=50)


def test_points_are_read_only_where_survivors_stand(spark, walk):
    rows = max(64, -(-walk.meta.count // P.PAGES))
    some = spark.createDataFrame([(17, 0), (18, 1), (20_000, 0)], "pos_leaf long, qi int")
    got = P.read_points(walk, some)
    assert {r.pos_leaf for r in walk.raw.join(got.select("series_id"), "series_id").select("pos_leaf").collect()} == {17, 18, 20_000}
    scanned = M.rows_scanned(P.read_points(walk, some).select("series_id"))
    assert 3 <= scanned < walk.meta.count // 4, scanned
    assert rows >= 1


def test_merged_runs():
    assert P.merged_runs([(5, 9), (0, 3), (3, 5), (20, 22)]) == [(0, 9), (20, 22)]
    spans = [(10 * i, 10 * i + 2) for i in range(50)] + [(1000, 1001)]
    runs = P.merged_runs(spans, 2)
    assert runs == [(0, 492), (1000, 1001)] and P.merged_runs([]) == []


def test_chunk_progress(spark, walk):
    q = C.external_queries(spark, 6, 64)
    run = P.search(walk, q, 3, "hybrid", overlap=False, stats=True, growth=2, requests=3)
    parts = [t["parts"] for t in run.trail]
    assert parts == [min(i + 1, 3) for i in range(len(parts))]
    progress = [t["progress"] for t in run.trail]
    assert progress == sorted(progress) and progress[-1] == (walk.meta.count if len(parts) >= 3 else progress[-1])
    by_map, by_own = run.counters["leaves_by_map"].sum(), run.counters.get("leaves_by_own", np.zeros(1)).sum()
    assert by_map + by_own > 0 and (run.counters["leaves_popped"] <= run.counters["leaves_inserted"]).all()
    truth = P.knn(walk, q, 3, "treequeue").collect()
    assert sorted(map(tuple, run.result.collect())) == sorted(map(tuple, truth))


def test_queues_are_dealt_round_robin(spark, walk):
    q = next(P.Queries.blocks(C.external_queries(spark, 3, 64), 64, 8, True))
    leaves = fill_queues(leaf_bounds(walk, q, np.full(3, 40.0)), 7)
    for r in leaves.groupBy("qi", "queue").count().groupBy("qi").agg(F.max("count").alias("a"), F.min("count").alias("b")).collect():
        assert r.a - r.b <= 1
    got = leaves.orderBy("qi", "queue", "at").collect()
    assert all(x.lbd2 <= y.lbd2 for x, y in zip(got, got[1:]) if (x.qi, x.queue) == (y.qi, y.queue))


@pytest.mark.parametrize("values", [[None], [[1.0, 2.0]], [[1.0, None, 2.0, 3.0]], [[1.0, float("nan"), 2.0, 3.0]], [[1.0] * 3, [1.0] * 5]])
def test_unclean_series_are_refused_or_dropped(spark, values):
    good = [(i, [float(i), 1.0, 2.0, 5.0 - i]) for i in range(5)]
    df = spark.createDataFrame(good + [(100 + i, v) for i, v in enumerate(values)], "series_id long, values array<double>")
    with pytest.raises(Exception):
        build_index(df, 4, w=2)
    ix = build_index(df, 4, w=2, on_bad="drop")
    assert ix.meta.count == 5 and {r.series_id for r in ix.raw.collect()} == set(range(5))


def test_no_queries_and_no_series(spark, walk):
    none = C.external_queries(spark, 0, 64)
    assert P.knn(walk, none, 3).count() == 0 and P.bitmap_scan(walk, none, 3).result.count() == 0
    empty = build_index(C.walks(spark, 0, 64), 64, w=8)
    assert P.knn(empty, C.external_queries(spark, 2, 64), 3).count() == 0


def test_joins(spark):
    points = spark.createDataFrame([(i,) for i in range(0, 40, 7)], "at long")
    spans = spark.createDataFrame([("a", 0, 15), ("b", 10, 30), ("c", 30, 30), ("d", 34, 36)], "name string, lo long, hi long")
    got = sorted((r.at, r.name) for r in interval_join(points, spans, "at", "lo", "hi", 8).collect())
    assert got == [(0, "a"), (7, "a"), (14, "a"), (14, "b"), (21, "b"), (28, "b"), (35, "d")]
    left = spark.createDataFrame([(1, 5), (1, 1), (2, 9), (3, 3)], "k long, at long")
    right = spark.createDataFrame([(1, 2, 20), (1, 5, 50), (2, 10, 100)], "k long, at long, v long")
    assert sorted((r.k, r.at, r.found or 0) for r in asof_join(left, right, "k", "at", "v", "found").collect()) == [(1, 1, 0), (1, 5, 50), (2, 9, 0), (3, 3, 0)]
