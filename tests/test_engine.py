"""Invariants of the summaries, the index and the search, and odd collections."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from series_engine.functions import breakpoints as bp
from series_engine.functions import distance as D
from series_engine.operators import analysis as A
from series_engine.operators import baselines as B
from series_engine.plans import metrics as M
from series_engine.plans import search as P
from series_engine.plans.index import append_index, build_index, choose_split, load_index, save_index, split_words
from series_engine.sources import collections as C

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def walks(spark):
    rng = np.random.RandomState(0)
    x = np.cumsum(rng.randn(300, 32), axis=1)
    x[1] = x[0]  # exact copy
    x[2] = 5.0  # constant
    return spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(x)], "series_id long, values array<double>")


@pytest.fixture(scope="module")
def asked(spark):
    rng = np.random.RandomState(1)
    return spark.createDataFrame([(i, np.cumsum(rng.randn(32)).tolist()) for i in range(6)], "query_id long, values array<double>")


@pytest.fixture(scope="module")
def index(walks):
    return build_index(walks, 32, w=8, leaf_capacity=10, n_chunks=8)


def rows(df):
    return sorted((r.query_id, r.rnk, r.series_id, round(r.distance, 9)) for r in df.collect())


def test_cubic_constants():
    a, b = bp.fit_cubic(256)
    assert abs(a - 5.418e-7) < 1e-9 and abs(b - 7.797e-3) < 1e-5


@pytest.mark.parametrize("mode", ["table", "cubic_consistent", "cubic_envelope"])
def test_bounds_are_bounds(mode):
    rng = np.random.RandomState(2)
    z = rng.randn(200, 32).cumsum(axis=1)
    z = (z - z.mean(axis=1, keepdims=True)) / z.std(axis=1, keepdims=True)
    means = z.reshape(200, 8, 4).mean(axis=2)
    words = np.searchsorted(bp.encoder_edges(256, "cubic" if mode == "cubic_consistent" else "table"), means, side="right")
    t = D.gap_table(means, 32, mode, 256)
    for i in range(0, 200, 20):
        low = D.word_bounds(t[i], words)
        real = D.real_distances(z, z[i])
        assert (low <= real * (1 + 1e-9) + 1e-9).all()
        part, stopped, evaluated = D.word_bounds_stopping(t[i], words, real.mean() / 4)
        assert evaluated <= words.size and np.allclose(part[~stopped], low[~stopped]) and (part[stopped] <= low[stopped] + 1e-9).all()
        for bits in (1, 3, 8):
            b = np.full_like(words, bits)
            assert (D.node_bounds(means[i : i + 1], *D.node_edges(words >> (8 - bits), b, mode, 256), 32)[0] <= low + 1e-9).all()


def test_raw_cubic_may_fail(spark, walks, asked):
    assert M.admissibility(walks, asked, 32, 8, "table").first()["violations"] == 0
    assert M.admissibility(walks, asked, 32, 8, "cubic_raw").first()["pairs"] == 1800


def test_split_is_most_even():
    rng = np.random.RandomState(3)
    words = rng.randint(0, 256, (50, 4)).astype(np.uint8)
    counts = rng.randint(1, 5, 50)
    bits = np.array([1, 1, 8, 1])
    s = choose_split(words, counts, bits, 8)
    uneven = [abs(2 * counts[(words[:, k] >> 6) & 1 == 1].sum() - counts.sum()) for k in (0, 1, 3)]
    assert uneven[[0, 1, 3].index(s)] == min(uneven)
    parts = [x for x in split_words(words, counts, np.ones(4, int), "r/", 10, 8)]
    leaves = [x for x in parts if x[0] == "leaf"]
    assert sorted(np.concatenate([x[6] for x in leaves]).tolist()) == list(range(50))
    assert [x[1] for x in leaves] == sorted(x[1] for x in leaves)


def test_layout(index):
    leaves = index.leaves.orderBy("pos_lo").collect()
    at = 0
    for r in leaves:
        assert r.pos_lo == at and r.series == r.pos_hi - r.pos_lo and r.chunk_lo == min(7, r.pos_lo * 8 // 300) and r.chunk_hi == min(7, (r.pos_hi - 1) * 8 // 300)
        at = r.pos_hi
    assert at == 300 and [r.leaf for r in leaves] == sorted(r.leaf for r in leaves)
    assert [r.pos_storage for r in index.summary.orderBy("series_id").collect()] == list(range(300))
    words = index.summary.groupBy("leaf").agg(F.count("*").alias("n"), F.countDistinct("word").alias("w")).collect()
    assert all(r.n <= 10 or r.w == 1 for r in words)


@pytest.mark.parametrize("k", [3])
def test_methods_equal_brute_force(index, walks, asked, k):
    want = rows(B.brute_force(walks, asked, k))
    for method in P.METHODS:
        run = P.search(index, asked, k, method, n_queues=3, stats=True)
        assert rows(run.result) == want, method
        c = run.counters
        assert (c["leaves_popped"] <= c["leaves_inserted"]).all()
        if method == "treequeue":
            tree = c["lbd"]
        assert (tree <= c["lbd"]).all() and (c["lbd"] <= 300).all()
    for options in ({"growth": 3}, {"single_pass": True, "mode": "cubic_envelope"}, {"overlap": False, "probe": 3}):
        assert rows(P.knn(index, asked, k, **options)) == want, options
    assert rows(P.bitmap_scan(index, asked, k).result) == want
    for scan in (B.pool_scan, B.solo_scan, B.device_scan):
        assert rows(scan(walks, asked, 32, k)) == want


def test_more_neighbours_than_series(spark, walks, asked):
    few = walks.where("series_id < 4")
    ix = build_index(few, 32, w=8, leaf_capacity=2, n_chunks=3)
    assert rows(P.knn(ix, asked, 9)) == rows(B.brute_force(few, asked, 9))
    one = build_index(walks.where("series_id = 5"), 32, w=8)
    assert P.knn(one, asked, 1).select("series_id").distinct().collect()[0][0] == 5
    none = build_index(walks.limit(0), 32, w=8)
    assert P.knn(none, asked, 1).count() == 0


def test_crowded_nodes_split_alike(index, walks):
    other = build_index(walks, 32, w=8, leaf_capacity=10, n_chunks=8, local_words=12)
    assert sorted(r.leaf for r in other.leaves.collect()) == sorted(r.leaf for r in index.leaves.collect())


def test_save_load_append(index, walks, asked, spark, tmp_path):
    save_index(index, str(tmp_path / "ix"))
    again = load_index(spark, str(tmp_path / "ix"))
    assert again.meta == index.meta and rows(P.knn(again, asked, 3)) == rows(P.knn(index, asked, 3))
    half = build_index(walks.where("series_id < 150"), 32, w=8, leaf_capacity=10, n_chunks=8)
    both = append_index(half, walks.where("series_id >= 150"))
    assert rows(P.knn(both, asked, 3)) == rows(P.knn(index, asked, 3))


def test_ranges_and_joins(index, walks, asked):
    near = {(r.query_id, r.series_id) for r in A.range_search(index, asked, 4.0).collect()}
    want = {(r.query_id, r.series_id) for r in B.brute_force(walks, asked, 300).where("distance <= 4").collect()}
    assert near == want
    as_queries = walks.select(F.col("series_id").alias("query_id"), "values")
    pairs = {(r.a, r.b) for r in A.similarity_join(index, 2.0).collect()}
    assert pairs == {(r.query_id, r.series_id) for r in B.brute_force(walks, as_queries, 300).where("distance <= 2 and query_id < series_id").collect()}


def test_warped_distance(index, asked):
    got = A.dtw_knn(index, asked.limit(2), 2, 3).collect()
    z = {r.series_id: np.array(r.z) for r in index.raw.collect()}
    q = P.Queries.of(asked.limit(2), 32, 8, True)
    for i, qid in enumerate(q.ids):
        all_d = sorted((D.dtw2(q.z[i], v, 3), s) for s, v in z.items())[:2]
        assert [(r.series_id, round(r.distance, 9)) for r in sorted(got, key=lambda r: r.rnk) if r.query_id == qid] == [(s, round(d**0.5, 9)) for d, s in all_d]


def test_clean(spark):
    bad = [(1, [1.0, 2.0]), (2, None), (3, [1.0]), (4, [float("nan"), 1.0]), (5, [None, 1.0]), (6, [float("inf"), 0.0])]
    df = spark.createDataFrame(bad, "series_id long, values array<double>")
    assert [r.series_id for r in C.clean(df, 2).collect()] == [1]
    assert C.clean(df, 2, "quarantine").where("bad").count() == 5
    with pytest.raises(Exception, match="not finite"):
        C.clean(df, 2, "fail").collect()


def test_sql_functions(spark):
    from series_engine.functions.sqlapi import register

    register(spark, 4, 2)
    r = spark.sql("SELECT se_paa(se_znorm(array(1D, 2D, 3D, 4D))) AS p, se_ed2(array(0D, 1D), array(3D, 5D)) AS d, se_znorm(array(2D, 2D)) AS c").first()
    assert np.allclose(r.p, [-0.894427191, 0.894427191]) and r.d == 25 and r.c == [0.0, 0.0]
    assert spark.sql("SELECT se_lbd2(p, se_word(p)) AS b FROM (SELECT array(0.3D, -0.3D) AS p)").first().b == 0
    assert spark.sql("SELECT * FROM se_windows(array(1D, 2D, 3D, 4D), 2, 2)").count() == 2


SMOKE = ["znorm_stats", "paa_ragged", "symbols_table", "lbd_pairs_table", "leaf_invariants", "chunk_layout", "knn_hybrid", "classify_embeddings", "stream_subsequences"]


@pytest.mark.parametrize("name", SMOKE)
def test_oracle(spark, sf, name):
    import __spark_entry__ as E

    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    got = E.queries()[name](spark, sf).toPandas()
    want = con.execute(E.oracle_sql()[name]).df()
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    a, b = (x[cols].sort_values(cols).reset_index(drop=True) for x in (got, want))
    for c in cols:
        if a[c].dtype.kind == "f":
            assert np.allclose(a[c], b[c], atol=1e-9)
        else:
            assert a[c].astype(str).tolist() == b[c].astype(str).tolist()
