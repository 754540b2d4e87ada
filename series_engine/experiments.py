"""The experiments as registered queries: answers with a DuckDB form where there is one, costs and seconds as rows."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from . import oracle as O
from .catalog import _KNN, EMB_Q, _words_sql, index_of, members, query, rounded, series_of
from .functions.breakpoints import MODES
from .operators import analysis as A
from .operators import baselines as B
from .plans import metrics as M
from .plans import search as P
from .plans.queues import descend, fill_queues, leaf_bounds
from .sources import collections as C


# --- variants of the search ------------------------------------------------------------------------------------


@query("knn_descent", _KNN)
def knn_descent(spark, sf):
    return rounded(P.knn(index_of(spark, sf), members(spark, sf), 10, "treequeue", descent=True))


@query("knn_early_bounds", _KNN)
def knn_early_bounds(spark, sf):
    return rounded(P.knn(index_of(spark, sf), members(spark, sf), 10, "hybrid", early=True, overlap=False))


@query("knn_one_request", _KNN)
def knn_one_request(spark, sf):
    return rounded(P.knn(index_of(spark, sf), members(spark, sf), 10, "hybrid", requests=1))


@query("knn_bitmap_refreshed", _KNN)
def knn_bitmap_refreshed(spark, sf):
    return rounded(P.bitmap_scan(index_of(spark, sf), members(spark, sf), 10, parts=3).result)


@query("knn_session", O.knn(O.EMB, O.noisy(O.EMB, 100, 0.1), 3))
def knn_session(spark, sf):
    """Queries one after the other."""
    return rounded(P.run_session(index_of(spark, sf), members(spark, sf, every=100), 3, "treequeue")[0])


# --- pruning ---------------------------------------------------------------------------------------------------

_ROOT8 = "list_sum(list_transform(range(1, 9), lambda i: (s[i] >> 7) << (8 - i)))::BIGINT"
_SPANS = f"SELECT root_word, (sum(n) OVER (ORDER BY root_word) - n)::BIGINT AS lo, (sum(n) OVER (ORDER BY root_word))::BIGINT AS hi FROM (SELECT {_ROOT8} AS root_word, count(*) AS n FROM ({_words_sql(8)}) GROUP BY 1)"
_ACTIVE = f"""{O.ranked(O.EMB, EMB_Q, 1)}, t AS MATERIALIZED ({_SPANS}), m AS (SELECT query_id, {O.means(64, 8)} AS m FROM q),
  a AS (SELECT query_id, root_word, lo, hi FROM m JOIN r USING (query_id), t WHERE list_sum(list_transform(range(1, 9), lambda i: pow(greatest(0, CASE WHEN (root_word >> (8 - i)) & 1 = 1 THEN -m[i] ELSE m[i] END), 2))) * 8 <= d * d)"""


def _at_truth(spark, sf):
    """Blocks of queries, with limits of a search that has ended: the true nearest distances."""
    ix = index_of(spark, sf)
    m = ix.meta
    for q in P.Queries.blocks(members(spark, sf), m.n, m.w, m.normalise):
        if not len(q):
            yield ix, q, np.zeros(0)
            continue
        asked = members(spark, sf).where(F.col("query_id").between(int(q.ids[0]), int(q.ids[-1])))
        true = {r["query_id"]: r["distance"] for r in B.pool_scan(C.embeddings(spark, sf), asked, 64, 1).collect()}
        yield ix, q, np.array([true[int(i)] ** 2 for i in q.ids])


def _named(df, q):
    return df.withColumn("query_id", F.get(F.array(*[F.lit(int(i)).cast("long") for i in q.ids]), "qi")).drop("qi")


@query("active_roots", _ACTIVE + " SELECT query_id, root_word, (hi - lo)::BIGINT AS series FROM a")
def active_roots(spark, sf):
    return _union([_named(P.active_roots(ix, q, limits), q).select("query_id", "root_word", "series") for ix, q, limits in _at_truth(spark, sf)])


@query("active_chunks", _ACTIVE + ", n AS (SELECT count(*) AS n FROM embeddings) SELECT DISTINCT query_id, c::INTEGER AS chunk_id FROM a, n, range(0, 32) x(c) WHERE c BETWEEN lo * 32 // n AND (hi - 1) * 32 // n")
def active_chunks(spark, sf):
    return _union([_named(P.active_chunks(ix, q, limits), q).select("query_id", "chunk_id") for ix, q, limits in _at_truth(spark, sf)])


@query("descent_agrees", f"SELECT count(*) AS queries, 0::BIGINT AS differences FROM ({EMB_Q})")
def descent_agrees(spark, sf):
    """Leaves reached from the roots are those that a look at every leaf finds."""
    parts = []
    for ix, q, limits in _at_truth(spark, sf):
        found, nodes = descend(ix, q, limits)
        a, b = (x.select("qi", "leaf") for x in (found, leaf_bounds(ix, q, limits)))
        differ = a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count("*").alias("differences"))
        parts.append(nodes.agg(F.count("*").alias("queries")).crossJoin(F.broadcast(differ)))
    return _union(parts).agg(*[F.sum(c).alias(c) for c in ("queries", "differences")])


@query("queue_turns")
def queue_turns(spark, sf):
    """How many leaves each query's queues hold, and the spread over queues (round robin: at most one apart)."""
    held = _union([_named(fill_queues(leaf_bounds(ix, q, limits * 1.5), 20), q) for ix, q, limits in _at_truth(spark, sf)]).groupBy("query_id", "queue").agg(F.count("*").alias("n"))
    return held.groupBy("query_id").agg(F.sum("n").alias("leaves"), F.max("n").alias("most"), F.min("n").alias("least"))


@query("chunk_progress")
def chunk_progress(spark, sf):
    """Leaves that took their bounds from the chunks done, and leaves that computed their own, wave by wave."""
    ix = index_of(spark, sf)
    run = P.search(ix, members(spark, sf), 1, "hybrid", overlap=False, stats=True, growth=4)
    by_map, by_own = (int(run.counters.get(c, np.zeros(1)).sum()) for c in ("leaves_by_map", "leaves_by_own"))
    return spark.createDataFrame([(t["wave"], t["parts"], t["progress"], by_map, by_own) for t in run.trail], "wave int, requests_done int, progress long, leaves_by_map long, leaves_by_own long")


# --- costs -----------------------------------------------------------------------------------------------------


def _stats(spark, index, queries, k=1, method="hybrid", **options):
    return P.search_stats(index, queries, k, method, **options).groupBy("method", "counter").agg(F.avg("value").alias("value"))


def _union(parts):
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


@query("phase_seconds")
def phase_seconds(spark, sf):
    """Where the seconds of a search go."""
    ix, q = index_of(spark, sf), members(spark, sf)
    rows = [(m, p, float(s)) for m in ("treequeue", "floatmap", "hybrid") for p, s in P.search(ix, q, 1, m).phases.items()]
    return spark.createDataFrame(rows, "method string, phase string, seconds double")


@query("bound_seconds")
def bound_seconds(spark, sf):
    """Seconds of bounds alone, edges from the table and by the cubic."""
    return M.bound_seconds(index_of(spark, sf), members(spark, sf))


@query("classification_seconds")
def classification_seconds(spark, sf):
    """Classification of every tenth vector by two methods: seconds in all and per object."""
    series = C.embeddings(spark, sf)
    ix = index_of(spark, sf)
    test = series.where("series_id % 10 = 0").select(F.col("series_id").alias("query_id"), "values")
    n, rows = test.count(), []
    for method in ("treequeue", "hybrid"):
        t = M.timed(lambda method=method: A.knn_classify(ix, test, series.select("series_id", "label"), 5, method), 1)
        rows.append((method, n, t["mean"], t["mean"] / max(1, n)))
    return spark.createDataFrame(rows, "method string, objects long, seconds double, per_object double")


@query("size_seconds")
def size_seconds(spark, sf):
    """One method and a scan over one to five times a base collection of walks."""
    rows = []
    for times in (1, 3, 5):
        walks, q = C.walks(spark, 2000 * times, 256), C.external_queries(spark, 5, 256)
        ix = P_index(walks)
        for name, run in (("treequeue", lambda: P.knn(ix, q, 1, "treequeue")), ("poolscan", lambda: B.pool_scan(walks, q, 256, 1))):
            rows.append((name, 2000 * times, M.timed(run, 1)["mean"]))
    return spark.createDataFrame(rows, "method string, series long, seconds double")


def P_index(series):
    from .plans.index import build_index

    return build_index(series, 256, w=16, leaf_capacity=100)


@query("unpruned_on_three_sets")
def unpruned_on_three_sets(spark, sf):
    """Series that the seed doesn't prune, by mode of bounds, on vectors, events and walks."""
    out = []
    for name, every in (("emb", 25), ("events", 1000), ("walk", None)):
        ix = index_of(spark, sf, name)
        q = C.external_queries(spark, 5, 256) if every is None else C.noisy_members(series_of(spark, sf, name)[0], every, 0.1)
        out.append(M.unpruned(ix, q, MODES).groupBy("mode").agg(F.avg("share").alias("share")).withColumn("collection", F.lit(name)))
    return _union(out)


@query("transfer_model")
def transfer_model(spark, sf):
    """Seconds to ship all points, the share left unpruned, and the words; bytes of points that a memory of words serves."""
    ix = index_of(spark, sf)
    raw, words = ix.meta.count * ix.meta.n * 4, ix.meta.count * ix.meta.w
    rows = [("points", raw, M.transfer_seconds(raw)), ("points left at 0.4 %", int(raw * 0.004), M.transfer_seconds(raw * 0.004)), ("words", words, M.transfer_seconds(words)), ("points served by 12 GB of words", int(M.servable_bytes(12e9)), 0.0)]
    return spark.createDataFrame(rows, "what string, bytes long, seconds double")
