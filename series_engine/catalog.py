"""Queries over the given tables, one per method, variant, measure or operator, with their DuckDB forms."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracle as O
from .functions import breakpoints as bp
from .functions import summarize as S
from .functions.distance import correlation, ed2, lbd2
from .operators import analysis as A
from .operators import baselines as B
from .plans import metrics as M
from .plans import search as P
from .plans.index import SeriesIndex, build_index, storage_report
from .sources import collections as C
from .sources.scratch import materialize
from .streaming import streams

QUERIES: dict = {}
ORACLES: dict[str, str] = {}

_INDEXES: dict[tuple, SeriesIndex] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def index_of(spark: SparkSession, sf: str, collection: str = "emb", **options) -> SeriesIndex:
    """Built once per session, tables and options."""
    key = (spark.sparkContext.applicationId, sf, collection, *sorted(options.items()))
    if key not in _INDEXES:
        series, n, build = series_of(spark, sf, collection)
        _INDEXES[key] = build_index(series, n, **(build | options))
    return _INDEXES[key]


def series_of(spark: SparkSession, sf: str, collection: str) -> tuple[DataFrame, int, dict]:
    if collection == "emb":
        return C.embeddings(spark, sf), 64, {"w": 8, "leaf_capacity": 20}
    if collection == "supplier":
        return C.supplier_walk(spark, sf, 256), 256, {"w": 16, "leaf_capacity": 200}
    if collection == "events":
        return C.event_windows(spark, sf, 32), 32, {"w": 8, "leaf_capacity": 50, "n_chunks": 16}
    if collection == "documents":
        return C.document_shapes(spark, sf), 64, {"w": 16, "leaf_capacity": 50}
    if collection == "walk":
        return C.random_walks(spark, 4000, 256), 256, {"w": 16, "leaf_capacity": 50}
    raise ValueError(collection)


def rounded(df: DataFrame) -> DataFrame:
    return df.select("query_id", F.col("rnk").cast("int").alias("rnk"), "series_id", F.round("distance", 4).alias("distance"))


def members(spark, sf, collection="emb", every=25, sigma=0.1):
    return C.noisy_members(series_of(spark, sf, collection)[0], every, sigma)


EMB_Q = O.noisy(O.EMB, 25, 0.1)


# --- summaries -------------------------------------------------------------------------------------------------


@query("znorm_stats", f"WITH s AS (SELECT series_id, v, {O.z()} AS z FROM ({O.EMB})) SELECT series_id, round(list_avg(v), 6) AS mean_before, round(list_stddev_pop(v), 6) AS sd_before, round(abs(list_avg(z)), 6) AS mean_after, round(list_stddev_pop(z), 6) AS sd_after FROM s")
def znorm_stats(spark, sf):
    mean = lambda c: F.aggregate(c, F.lit(0.0), lambda s, x: s + x) / F.size(c)
    sd = lambda c: F.sqrt(F.aggregate(F.transform(c, lambda x: (x - mean(c)) * (x - mean(c))), F.lit(0.0), lambda s, x: s + x) / F.size(c))
    s = C.embeddings(spark, sf).withColumn("z", S.znormalize(F.col("values")))
    return s.select("series_id", F.round(mean(F.col("values")), 6).alias("mean_before"), F.round(sd(F.col("values")), 6).alias("sd_before"), F.round(F.abs(mean(F.col("z"))), 6).alias("mean_after"), F.round(sd(F.col("z")), 6).alias("sd_after"))


def _points(df, value):
    return df.select("series_id", F.posexplode(value).alias("segment", "x")).select("series_id", "segment", (F.round("x", 4) + 0.0).alias("mean"))


def _points_sql(series, value):
    return f"WITH s AS (SELECT series_id, {O.z()} AS z FROM ({series})), p AS (SELECT series_id, {value} AS m FROM s) SELECT series_id, (i - 1)::INTEGER AS segment, round(m[i], 4) + 0.0 AS mean FROM (SELECT series_id, m, unnest(range(1, len(m) + 1)) AS i FROM p)"


@query("paa_embeddings", _points_sql(O.EMB, O.means(64, 16)))
def paa_embeddings(spark, sf):
    return _points(C.embeddings(spark, sf), S.paa(S.znormalize(F.col("values")), 64, 16))


@query("paa_events", _points_sql(O.events(), O.means(32, 8)))
def paa_events(spark, sf):
    return _points(C.event_windows(spark, sf, 32), S.paa(S.znormalize(F.col("values")), 32, 8))


_RAGGED = "list_transform(range(0, 6), lambda s: list_sum(list_transform(range(1, 65), lambda i: z[i] * greatest(0, least(i, (s + 1) * 64 / 6.0) - greatest(i - 1, s * 64 / 6.0)))) / (64 / 6.0))"


@query("paa_ragged", _points_sql(O.EMB, _RAGGED))
def paa_ragged(spark, sf):
    return _points(C.embeddings(spark, sf), S.paa_weighted(S.znormalize(F.col("values")), 64, 6))


def _words(spark, sf, w=16, encoder="table"):
    return C.embeddings(spark, sf).select("series_id", S.symbols(S.paa(S.znormalize(F.col("values")), 64, w), 256, encoder).alias("word"))


def _words_sql(w=16, encoder="table"):
    return f"SELECT series_id, {O.symbols(O.means(64, w), encoder)} AS s FROM (SELECT series_id, {O.z()} AS z FROM ({O.EMB}))"


def _text(word):
    return F.array_join(F.transform(word, lambda s: s.cast("string")), ",").alias("word")


for _enc in ("table", "cubic"):

    @query(f"symbols_{_enc}", f"SELECT series_id, list_aggregate(list_transform(s, lambda x: x::VARCHAR), 'string_agg', ',') AS word FROM ({_words_sql(16, _enc)})")
    def symbols(spark, sf, encoder=_enc):
        return _words(spark, sf, 16, encoder).select("series_id", _text(F.col("word")))


@query("symbols_coarse", f"SELECT series_id, list_aggregate(list_transform(s, lambda x: (x >> 5)::VARCHAR), 'string_agg', ',') AS word FROM ({_words_sql()})")
def symbols_coarse(spark, sf):
    return _words(spark, sf).select("series_id", _text(S.coarsen(F.col("word"), 3)))


_ROOT = "list_sum(list_transform(range(1, 9), lambda i: (s[i] >> 7) << (8 - i)))::BIGINT"


@query("root_word_histogram", f"SELECT {_ROOT} AS root_word, count(*) AS n FROM ({_words_sql(8)}) GROUP BY 1")
def root_word_histogram(spark, sf):
    return _words(spark, sf, 8).groupBy(S.root_word(F.col("word")).cast("long").alias("root_word")).agg(F.count("*").alias("n"))


@query("packed_words", f"SELECT series_id, list_aggregate(list_transform(s, lambda x: upper(printf('%02x', x))), 'string_agg', '') AS packed, 8::INTEGER AS bytes FROM ({_words_sql(8)})")
def packed_words(spark, sf):
    p = _words(spark, sf, 8).select("series_id", S.pack_word(F.col("word")).alias("p"))
    return p.select("series_id", F.hex("p").alias("packed"), F.octet_length("p").alias("bytes"))


_BORDERS = f"""WITH b AS (SELECT {O.literal(bp.breakpoints())} AS e, {O.literal(bp.cubic_breakpoints())} AS c),
  w AS (SELECT {O.symbols(O.means(64, 16), "table")} AS t, {O.symbols(O.means(64, 16), "cubic")} AS u FROM (SELECT {O.z()} AS z FROM ({O.EMB}))),
  x AS (SELECT unnest(range(least(t, u), greatest(t, u))) AS idx FROM (SELECT unnest(t) AS t, unnest(u) AS u FROM w) WHERE t <> u),
  n AS (SELECT idx, count(*) AS means FROM x GROUP BY 1)
  SELECT r.idx, exact, cubic, error, coalesce(means, 0)::BIGINT AS means FROM (SELECT i - 1 AS idx, round(e[i], 6) AS exact, round(c[i], 6) AS cubic, round(c[i] - e[i], 6) AS error FROM (SELECT *, unnest(range(1, 256)) AS i FROM b)) r LEFT JOIN n ON n.idx = r.idx"""


@query("breakpoint_error_table", _BORDERS)
def breakpoint_error_table(spark, sf):
    """Borders of the table and of the cubic, and how many segment means of the vectors fall between the two."""
    means = S.paa(S.znormalize(F.col("values")), 64, 16)
    both = C.embeddings(spark, sf).select(F.explode(F.arrays_zip(S.symbols(means).alias("t"), S.symbols(means, 256, "cubic").alias("u"))).alias("s")).select("s.t", "s.u").where("t <> u")
    found = both.select(F.explode(F.sequence(F.least("t", "u"), F.greatest("t", "u") - 1)).alias("idx")).groupBy("idx").agg(F.count("*").alias("means"))
    table = bp.error_table(spark).join(found, "idx", "left")
    return table.select(F.col("idx").cast("long").alias("idx"), *[F.round(c, 6).alias(c) for c in ("exact", "cubic", "error")], F.coalesce("means", F.lit(0).cast("long")).alias("means"))


@query("storage_ratio", f"SELECT count(*) AS series, count(*) * 64 * 4 AS raw_bytes, count(*) * 8 AS word_bytes, 32.0::DOUBLE AS ratio FROM ({O.EMB})")
def storage_ratio(spark, sf):
    r = storage_report(index_of(spark, sf))
    return r.select("series", F.col("raw_bytes").cast("long").alias("raw_bytes"), F.col("word_bytes").cast("long").alias("word_bytes"), F.col("ratio").cast("double").alias("ratio"))


# --- index -----------------------------------------------------------------------------------------------------


@query("index_root_counts", f"SELECT {_ROOT} AS root_word, count(*) AS series FROM ({_words_sql(8)}) GROUP BY 1")
def index_root_counts(spark, sf):
    return index_of(spark, sf).roots.select("root_word", F.col("series").cast("long").alias("series"))


_CHECKS = "SELECT * FROM (VALUES ('gaps', 0::BIGINT), ('over_capacity', 0::BIGINT), ('series_missing', 0::BIGINT), ('words_outside_leaf', 0::BIGINT)) t(name, violations)"


@query("leaf_invariants", _CHECKS)
def leaf_invariants(spark, sf):
    """Leaves tile the positions, hold at most their capacity, and every word lies under its leaf."""
    ix = index_of(spark, sf)
    # every leaf but the first starts where another one ends
    ends = ix.leaves.select(F.col("pos_hi").alias("pos_lo"))
    gaps = ix.leaves.select("pos_lo").where("pos_lo > 0").join(ends, "pos_lo", "left_anti").agg(F.count("*").alias("v"))
    words = ix.summary.groupBy("leaf").agg(F.count("*").alias("n"), F.countDistinct("word").alias("words"))
    over = words.agg(F.sum(((F.col("n") > ix.meta.leaf_capacity) & (F.col("words") > 1)).cast("long")).alias("v"))
    missing = ix.leaves.agg((F.sum("series") - ix.meta.count).alias("v"))
    byte = lambda c, i: F.conv(F.substring(F.hex(c), 2 * i + 1, 2), 16, 10).cast("int")
    full = ix.meta.cardinality.bit_length() - 1
    outside = F.lit(False)
    for i in range(ix.meta.w):
        outside = outside | (F.call_function("shiftright", byte("word", i), F.lit(full) - byte("bits", i)) != byte("prefix", i))
    roots = ix.summary.select("leaf", "word").join(ix.leaves.select("leaf", "prefix", "bits"), "leaf").agg(F.sum(outside.cast("long")).alias("v"))
    out = None
    for name, df in (("gaps", gaps), ("over_capacity", over), ("series_missing", missing), ("words_outside_leaf", roots)):
        row = df.select(F.lit(name).alias("name"), F.col("v").cast("long").alias("violations"))
        out = row if out is None else out.unionByName(row)
    return out


@query("chunk_layout", f"SELECT least(31, ((r - 1) * 32 // n))::INTEGER AS chunk_id, count(*) AS series FROM (SELECT row_number() OVER () AS r, count(*) OVER () AS n FROM ({O.EMB})) GROUP BY 1")
def chunk_layout(spark, sf):
    return index_of(spark, sf).summary.groupBy("chunk_id").agg(F.count("*").alias("series"))


@query("storage_positions", f"SELECT series_id, row_number() OVER (ORDER BY series_id) - 1 AS pos_storage FROM ({O.EMB})")
def storage_positions(spark, sf):
    return index_of(spark, sf).summary.select("series_id", "pos_storage")


# --- distances and bounds --------------------------------------------------------------------------------------


def _pairs(spark, sf, mode=None, encoder="table"):
    z = C.embeddings(spark, sf).select("series_id", S.znormalize(F.col("values")).alias("z"))
    q = members(spark, sf, every=50).select("query_id", S.znormalize(F.col("values")).alias("q"))
    if mode is None:
        return z.crossJoin(F.broadcast(q)).select("query_id", "series_id", F.round(F.sqrt(ed2(F.col("z"), F.col("q"))), 4).alias("distance"))
    z = z.withColumn("s", S.symbols(S.paa(F.col("z"), 64, 16), 256, encoder)).drop("z")
    q = q.withColumn("m", S.paa(F.col("q"), 64, 16)).drop("q")
    return z.crossJoin(F.broadcast(q)).select("query_id", "series_id", F.round(F.sqrt(lbd2(F.col("m"), F.col("s"), 64, 16, mode)), 4).alias("bound"))


_PAIR_Q = O.noisy(O.EMB, 50, 0.1)


@query("ed_pairs", f"WITH {O.pairs(O.EMB, _PAIR_Q)} SELECT query_id, series_id, round(d, 4) AS distance FROM d")
def ed_pairs(spark, sf):
    return _pairs(spark, sf)


def _bound_sql(mode, encoder):
    return f"""WITH s AS MATERIALIZED ({_words_sql(16, encoder)}), q AS MATERIALIZED (SELECT query_id, {O.means(64, 16)} AS m FROM (SELECT query_id, {O.z()} AS z FROM ({_PAIR_Q})))
      SELECT query_id, series_id, round(sqrt({O.bound(64, 16, mode)}), 4) AS bound FROM s, q"""


for _mode in bp.MODES:
    _encoder = "cubic" if _mode == "cubic_consistent" else "table"

    @query(f"lbd_pairs_{_mode}", _bound_sql(_mode, _encoder))
    def lbd_pairs(spark, sf, mode=_mode, encoder=_encoder):
        return _pairs(spark, sf, mode, encoder)


def _violations_sql(mode, encoder):
    return f"""SELECT '{mode}' AS mode, count(*) AS pairs, count(*) FILTER (WHERE l > d * (1 + 1e-9) + 1e-9) AS violations FROM (SELECT pow(list_distance(q.z, s.z), 2) AS d, {O.bound(64, 16, mode)} AS l
      FROM (SELECT z, s FROM (SELECT series_id, {O.z()} AS z FROM ({O.EMB})) JOIN ({_words_sql(16, encoder)}) USING (series_id)) s, (SELECT z, {O.means(64, 16)} AS m FROM (SELECT {O.z()} AS z FROM ({_PAIR_Q}))) q)"""


@query("lbd_admissibility", " UNION ALL ".join(_violations_sql(m, "cubic" if m == "cubic_consistent" else "table") for m in ("table", "cubic_consistent", "cubic_envelope")))
def lbd_admissibility(spark, sf):
    out = None
    for mode in ("table", "cubic_consistent", "cubic_envelope"):
        one = M.admissibility(C.embeddings(spark, sf), members(spark, sf, every=50), 64, 16, mode, "cubic" if mode == "cubic_consistent" else "table")
        out = one if out is None else out.unionByName(one)
    return out


_BOTH = f"""WITH s AS MATERIALIZED (SELECT series_id, z, s FROM (SELECT series_id, {O.z()} AS z FROM ({O.EMB})) JOIN ({_words_sql()}) USING (series_id)),
  q AS MATERIALIZED (SELECT query_id, z, {O.means(64, 16)} AS m FROM (SELECT query_id, {O.z()} AS z FROM ({_PAIR_Q}))),
  p AS (SELECT pow(list_distance(q.z, s.z), 2) AS d, {{bound}} AS l FROM s, q)"""


@query("lbd_raw_cubic_violations", _BOTH.format(bound=O.bound(64, 16, "cubic_raw")) + " SELECT 'cubic_raw' AS mode, count(*) AS pairs, count(*) FILTER (WHERE l > d * (1 + 1e-9) + 1e-9) AS violations FROM p")
def lbd_raw_cubic_violations(spark, sf):
    return M.admissibility(C.embeddings(spark, sf), members(spark, sf, every=50), 64, 16, "cubic_raw")


@query("bound_tightness", _BOTH.format(bound=O.bound(64, 16, "table")) + " SELECT round(avg(sqrt(l / d)), 4) AS tightness FROM p WHERE d > 0")
def bound_tightness(spark, sf):
    return M.tightness(C.embeddings(spark, sf), members(spark, sf, every=50), 64, 16)


# --- search methods --------------------------------------------------------------------------------------------

_KNN = O.knn(O.EMB, EMB_Q, 10)

for _method in P.METHODS:

    @query(f"knn_{_method}", _KNN)
    def knn_method(spark, sf, method=_method):
        return rounded(P.knn(index_of(spark, sf), members(spark, sf), 10, method))


@query("knn_hybrid_waves", _KNN)
def knn_hybrid_waves(spark, sf):
    return rounded(P.knn(index_of(spark, sf), members(spark, sf), 10, "hybrid", growth=8))


@query("knn_hybrid_single_pass", _KNN)
def knn_hybrid_single_pass(spark, sf):
    return rounded(P.knn(index_of(spark, sf), members(spark, sf), 10, "hybrid", single_pass=True))


@query("knn_hybrid_envelope", _KNN)
def knn_hybrid_envelope(spark, sf):
    return rounded(P.knn(index_of(spark, sf), members(spark, sf), 10, "hybrid", mode="cubic_envelope"))


@query("knn_hybrid_cubic", _KNN)
def knn_hybrid_cubic(spark, sf):
    return rounded(P.knn(index_of(spark, sf, encoder="cubic"), members(spark, sf), 10, "hybrid", mode="cubic_consistent"))


@query("knn_bitmap_scan", _KNN)
def knn_bitmap_scan(spark, sf):
    return rounded(P.bitmap_scan(index_of(spark, sf), members(spark, sf), 10).result)


for _name, _scan in (("poolscan", B.pool_scan), ("soloscan", B.solo_scan), ("devicescan", B.device_scan)):

    @query(f"knn_{_name}", _KNN)
    def knn_scan(spark, sf, scan=_scan):
        return rounded(scan(C.embeddings(spark, sf), members(spark, sf), 64, 10))


@query("knn_bruteforce", _KNN)
def knn_bruteforce(spark, sf):
    return rounded(B.brute_force(C.embeddings(spark, sf), members(spark, sf), 10))


for _sigma in (1, 2, 5, 10, 20):

    @query(f"nn_noise_sigma_{_sigma}", O.knn(O.EMB, O.noisy(O.EMB, 25, _sigma / 100), 1))
    def nn_noise(spark, sf, sigma=_sigma / 100):
        return rounded(P.knn(index_of(spark, sf), members(spark, sf, sigma=sigma), 1))


@query("knn_supplier_walk", O.knn(O.supplier(), O.noisy(O.supplier(), 100, 0.1), 3))
def knn_supplier_walk(spark, sf):
    cut = materialize(C.cut_series(*C.supplier_points(spark, sf), 256), "stretches")
    asked = C.noisy_members(C.windows(cut, 256, every=100), 100, 0.1)
    return rounded(A.knn_windows(cut, asked, 256, 16, 3, method="sorted_pruned", leaf_capacity=200))


for _name, _collection, _sql, _every in (("knn_event_windows", "events", O.events(), 100), ("knn_doc_shape", "documents", O.DOC, 50)):

    @query(_name, O.knn(_sql, O.noisy(_sql, _every, 0.1), 3))
    def knn_collection(spark, sf, collection=_collection, every=_every):
        return rounded(P.knn(index_of(spark, sf, collection), members(spark, sf, collection, every), 3, "sorted_pruned"))


@query("knn_k_sweep", "WITH k(k) AS (VALUES (1), (5), (10), (20), (50)), x AS (" + O.knn(O.EMB, EMB_Q, 50) + ") SELECT k::INTEGER AS k, x.* FROM k, x WHERE rnk <= k")
def knn_k_sweep(spark, sf):
    out = None
    for k in (1, 5, 10, 20, 50):
        one = rounded(P.knn(index_of(spark, sf), members(spark, sf), k, single_pass=True)).withColumn("k", F.lit(k))
        out = one if out is None else out.unionByName(one)
    return out


@query("approx_seed_upper_bound", f"SELECT count(*) AS queries, 0::BIGINT AS below_truth FROM ({EMB_Q})")
def approx_seed_upper_bound(spark, sf):
    seeds = P.approximate_search(index_of(spark, sf), members(spark, sf)).select("query_id", F.col("distance").alias("seed"))
    true = B.pool_scan(C.embeddings(spark, sf), members(spark, sf), 64, 1).select("query_id", "distance")
    return seeds.join(true, "query_id").agg(F.count("*").alias("queries"), F.sum((F.col("seed") < F.col("distance") - 1e-9).cast("long")).alias("below_truth"))


@query("knn_exactness", "SELECT 0::BIGINT AS differences")
def knn_exactness(spark, sf):
    return M.exactness(P.knn(index_of(spark, sf), members(spark, sf), 5), B.brute_force(C.embeddings(spark, sf), members(spark, sf), 5))


@query("approx_recall")
def approx_recall(spark, sf):
    """Recall of the seed alone and of the raw cubic bounds."""
    true = B.pool_scan(C.embeddings(spark, sf), members(spark, sf), 64, 5).cache()
    a = M.recall(P.approximate_search(index_of(spark, sf), members(spark, sf), 5), true).withColumn("answer", F.lit("seed"))
    return a.unionByName(M.recall(P.knn(index_of(spark, sf), members(spark, sf), 5, mode="cubic_raw", single_pass=True), true).withColumn("answer", F.lit("cubic_raw")))


@query("range_search", f"WITH {O.pairs(O.EMB, EMB_Q)} SELECT query_id, series_id, round(d, 4) AS distance FROM d WHERE d <= 8")
def range_search(spark, sf):
    return A.range_search(index_of(spark, sf), members(spark, sf), 8.0).select("query_id", "series_id", F.round("distance", 4).alias("distance"))


@query("corr_topk", O.ranked(O.EMB, EMB_Q, 5) + " SELECT query_id, rnk, series_id, round(1 - d * d / 128, 4) AS correlation FROM r")
def corr_topk(spark, sf):
    return A.correlation_topk(index_of(spark, sf), members(spark, sf), 5).select("query_id", F.col("rnk").cast("int").alias("rnk"), "series_id", F.round("correlation", 4).alias("correlation"))


_SELF = f"WITH s AS MATERIALIZED (SELECT series_id, {O.z()} AS z FROM ({O.DOC})), p AS (SELECT a.series_id AS a, b.series_id AS b, list_distance(a.z, b.z) AS distance FROM s a, s b WHERE a.series_id < b.series_id)"


@query("similarity_selfjoin", _SELF + " SELECT a, b, round(distance, 4) AS distance FROM p WHERE distance <= 1.0")
def similarity_selfjoin(spark, sf):
    return A.similarity_join(index_of(spark, sf, "documents"), 1.0).select("a", "b", F.round("distance", 4).alias("distance"))


@query("motifs", _SELF + " SELECT a, b, round(distance, 4) AS distance FROM p WHERE distance <= 1.0 ORDER BY round(distance, 9), a, b LIMIT 10")
def motifs(spark, sf):
    return A.motifs(index_of(spark, sf, "documents"), 1.0, 10).select("a", "b", F.round("distance", 4).alias("distance"))


@query("series_clusters", _SELF.replace("WITH ", "WITH RECURSIVE ") + ", e AS (SELECT a, b FROM p WHERE distance <= 1.0 UNION SELECT b, a FROM p WHERE distance <= 1.0), c AS (SELECT series_id, series_id AS low FROM s UNION SELECT e.b, c.low FROM c JOIN e ON e.a = c.series_id WHERE c.low < e.b) SELECT series_id, min(low) AS cluster FROM c GROUP BY 1")
def series_clusters(spark, sf):
    return A.cluster_by_links(index_of(spark, sf, "documents"), 1.0)


@query("knn_outliers", O.ranked(O.EMB, EMB_Q, 5) + " SELECT query_id, round(d, 4) AS distance FROM r WHERE rnk = 5 ORDER BY round(d, 9) DESC, query_id LIMIT 5")
def knn_outliers(spark, sf):
    return A.knn_outliers(index_of(spark, sf), members(spark, sf), 5, 5).select("query_id", F.round("distance", 4).alias("distance"))


_SUBSEQ_Q = O.noisy(O.events(), 100, 0.05)


@query("subsequence_search", O.ranked(O.events(), _SUBSEQ_Q, 2) + " SELECT query_id, rnk, series_id // 1000000 AS source, series_id % 1000000 AS \"offset\", round(d, 4) AS distance FROM r")
def subsequence_search(spark, sf):
    cut = materialize(C.cut_series(*C.event_points(spark, sf), 32), "stretches")
    asked = C.noisy_members(C.windows(cut, 32, every=100), 100, 0.05)
    found = A.subsequences(cut, asked, 32, 8, 2, 1, leaf_capacity=50)
    return found.select("query_id", F.col("rnk").cast("int").alias("rnk"), "source", "offset", F.round("distance", 4).alias("distance"))


@query("dtw_knn")
def dtw_knn(spark, sf):
    return rounded(A.dtw_knn(index_of(spark, sf), members(spark, sf, every=100), 3, 3))


# --- classification --------------------------------------------------------------------------------------------


def _classify_sql(series, labels, every, k):
    train = f"SELECT * FROM ({series}) WHERE series_id % {every} <> 0"
    test = f"SELECT series_id AS query_id, v FROM ({series}) WHERE series_id % {every} = 0"
    return O.ranked(train, test, k) + f""", l AS ({labels}), v AS (SELECT query_id, label, count(*) AS votes, min(rnk) AS nearest FROM r JOIN l USING (series_id) GROUP BY 1, 2),
      c AS (SELECT query_id, arg_min(label, [-votes, nearest]) AS predicted FROM v GROUP BY 1)"""


def _classified(spark, sf, collection, labels, every, k):
    series, n, build = series_of(spark, sf, collection)
    key = (spark.sparkContext.applicationId, sf, collection, "train", every)
    if key not in _INDEXES:
        _INDEXES[key] = build_index(series.where(F.col("series_id") % every != 0), n, **build)
    test = series.where(F.col("series_id") % every == 0).select(F.col("series_id").alias("query_id"), "values")
    return A.knn_classify(_INDEXES[key], test, labels, k)


_EMB_LABELS = "SELECT vec_id AS series_id, label FROM embeddings"


@query("classify_embeddings", _classify_sql(O.EMB, _EMB_LABELS, 10, 5) + " SELECT query_id, predicted FROM c")
def classify_embeddings(spark, sf):
    return _classified(spark, sf, "emb", C.embeddings(spark, sf), 10, 5)


for _label in ("quality", "toxic"):
    _doc = _classify_sql(f"SELECT d.* FROM ({O.DOC}) d JOIN labels ON doc_id = series_id", f"SELECT doc_id AS series_id, {_label} AS label FROM labels", 7, 5)

    @query(f"classify_doc_{_label}", _doc + " SELECT query_id, predicted FROM c")
    def classify_doc(spark, sf, label=_label):
        labels = C.table(spark, sf, "labels").select(F.col("doc_id").alias("series_id"), F.col(label).alias("label"))
        series = C.document_shapes(spark, sf).join(labels.select("series_id"), "series_id", "left_semi")
        key = (spark.sparkContext.applicationId, sf, "labelled")
        if key not in _INDEXES:
            _INDEXES[key] = build_index(series.where(F.col("series_id") % 7 != 0), 64, w=16, leaf_capacity=50)
        return A.knn_classify(_INDEXES[key], series.where(F.col("series_id") % 7 == 0).select(F.col("series_id").alias("query_id"), "values"), labels, 5)


@query("confusion_matrix", _classify_sql(O.EMB, _EMB_LABELS, 10, 5) + " SELECT label AS actual, predicted, count(*) AS n FROM c JOIN l ON series_id = query_id GROUP BY 1, 2")
def confusion(spark, sf):
    truth = C.embeddings(spark, sf).select(F.col("series_id").alias("query_id"), "label")
    return A.confusion_matrix(classify_embeddings(spark, sf), truth)


@query("classify_accuracy", _classify_sql(O.EMB, _EMB_LABELS, 10, 5) + " SELECT round(avg((predicted = label)::INTEGER), 4) AS accuracy, count(*) AS n FROM c JOIN l ON series_id = query_id")
def classify_accuracy(spark, sf):
    truth = C.embeddings(spark, sf).select(F.col("series_id").alias("query_id"), "label")
    return A.accuracy(classify_embeddings(spark, sf), truth).select(F.round("accuracy", 4).alias("accuracy"), "n")


# --- cost measures and workloads -------------------------------------------------------------------------------


@query("counters_ablation")
def counters_ablation(spark, sf):
    """Queue inserts and pops, bounds and distances per method, as means over queries."""
    ix = index_of(spark, sf, "walk")
    out = None
    for method in P.METHODS:
        one = P.search_stats(ix, C.external_queries(spark, 5, 256), 1, method)
        out = one if out is None else out.unionByName(one)
    return out.groupBy("method", "counter").agg(F.avg("value").alias("value"))


@query("counters_difficulty")
def counters_difficulty(spark, sf):
    out = None
    for sigma in (0.01, 0.05, 0.2):
        one = P.search_stats(index_of(spark, sf), members(spark, sf, sigma=sigma)).withColumn("sigma", F.lit(sigma))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("sigma", "counter").agg(F.avg("value").alias("value"))


@query("tuning_chunks")
def tuning_chunks(spark, sf):
    out = None
    for n_chunks in (1, 8, 32):
        one = P.search_stats(index_of(spark, sf, n_chunks=n_chunks), members(spark, sf)).withColumn("n_chunks", F.lit(n_chunks))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("n_chunks", "counter").agg(F.avg("value").alias("value"))


@query("tuning_queues")
def tuning_queues(spark, sf):
    out = None
    for n_queues in (1, 20, 64):
        one = P.search_stats(index_of(spark, sf), members(spark, sf), n_queues=n_queues).withColumn("n_queues", F.lit(n_queues))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("n_queues", "counter").agg(F.avg("value").alias("value"))


@query("bsf_updates")
def bsf_updates(spark, sf):
    out = None
    for k in (1, 10, 50):
        one = P.search_stats(index_of(spark, sf), members(spark, sf), k, growth=8).where("counter in ('bsf_updates', 'waves')").withColumn("k", F.lit(k))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("k", "counter").agg(F.max("value").alias("value"))


@query("unpruned_by_mode")
def unpruned_by_mode(spark, sf):
    return M.unpruned(index_of(spark, sf), members(spark, sf)).groupBy("mode").agg(F.avg("share").alias("share"))


@query("survivor_bitmaps")
def survivor_bitmaps(spark, sf):
    return P.survivor_bitmaps(index_of(spark, sf), members(spark, sf)).select("query_id", "bucket", "survivors")


@query("random_walk_points", f"SELECT s AS series_id, p AS pos, round(sum(x + {O.gaussian_sql('s * 64 + p', 16)}) OVER (PARTITION BY s ORDER BY p), 4) AS value FROM (SELECT vec_id AS s, unnest(embedding::DOUBLE[]) AS x, unnest(range(64)) AS p FROM embeddings)")
def random_walk_points(spark, sf):
    """Walks whose steps are a vector's components plus Gaussian draws."""
    walks = C.drifting_walks(C.embeddings(spark, sf), 64)
    return walks.select("series_id", F.posexplode("values").alias("pos", "x")).select("series_id", F.col("pos").cast("long").alias("pos"), F.round("x", 4).alias("value"))


# --- streaming -------------------------------------------------------------------------------------------------


def _events(spark, sf):
    return streams.event_stream(spark, f"{sf}/events.parquet*")


def _window_sql(length, slide):
    n = length // slide
    return f"""SELECT (time_bucket(INTERVAL {slide} HOUR, ts) - i * INTERVAL {slide} HOUR)::TIMESTAMP AS window_start, (time_bucket(INTERVAL {slide} HOUR, ts) - i * INTERVAL {slide} HOUR + INTERVAL {length} HOUR)::TIMESTAMP AS window_end,
      user_id, count(*) AS n, round(sum(value), 4) AS total FROM events, range({n}) r(i) GROUP BY ALL"""


for _name, _length, _slide in (("stream_windows_tumbling", 24, 24), ("stream_windows_sliding", 24, 12)):

    @query(_name, _window_sql(_length, _slide))
    def stream_windows(spark, sf, name=_name, length=_length, slide=_slide):
        return streams.run_to_table(streams.windowed(_events(spark, sf), f"{length} hours", None if length == slide else f"{slide} hours"), name, "complete")


@query("stream_windows_session", "WITH g AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS sid FROM (SELECT *, (ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) >= INTERVAL 6 HOUR)::INTEGER AS new FROM events)) SELECT min(ts) AS window_start, max(ts) + INTERVAL 6 HOUR AS window_end, user_id, count(*) AS n FROM g GROUP BY user_id, coalesce(sid, 0)")
def stream_windows_session(spark, sf):
    return streams.run_to_table(streams.sessions(_events(spark, sf), "6 hours"), "sessions", "complete")


@query("stream_dedup", "SELECT event_id, user_id FROM events")
def stream_dedup(spark, sf):
    return streams.run_to_table(streams.deduplicated(_events(spark, sf)).select("event_id", "user_id"), "dedup")


@query("stream_subsequences", f"SELECT source AS user_id, \"offset\", round(v[1], 4) AS first, round(v[32], 4) AS last FROM ({O.events(32, 1)})")
def stream_subsequences(spark, sf):
    out = streams.run_to_table(streams.subsequences(_events(spark, sf), 32), "subsequences")
    return out.select("user_id", "offset", F.round(F.col("values")[0], 4).alias("first"), F.round(F.col("values")[31], 4).alias("last"))


@query("stream_interval_join", "SELECT a.event_id AS left_id, b.event_id AS right_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR")
def stream_interval_join(spark, sf):
    return streams.run_to_table(streams.interval_join(_events(spark, sf), _events(spark, sf), "2 HOURS"), "interval-join")


def _arriving(spark, sf, late=None):
    """The events in several micro-batches."""
    return streams.stage_in_order(C.table(spark, sf, "events"), 4, late=late)


_EVENT_Q = O.noisy(O.events(), 1000, 0.1)


@query("stream_bsf", O.ranked(O.events(), _EVENT_Q, 1) + " SELECT query_id, series_id, round(d, 4) AS distance FROM r")
def stream_bsf(spark, sf):
    """Nearest window yet of each query while events arrive."""
    near = streams.best_so_far(streams.subsequences(_arriving(spark, sf), 32), members(spark, sf, "events", 1000))
    return near.select("query_id", "series_id", F.round("distance", 4).alias("distance"))


_WINDOWS64 = f"SELECT series_id AS query_id, v FROM ({O.events(64, 1)})"


@query("stream_monitor", O.ranked(O.EMB, _WINDOWS64, 1) + " SELECT query_id // 1000000 AS user_id, query_id % 1000000 AS \"offset\", rnk, series_id, round(d, 4) AS distance FROM r")
def stream_monitor(spark, sf):
    """Every window that arrives is a query against a standing index."""
    near = streams.monitor(streams.subsequences(_arriving(spark, sf), 64), index_of(spark, sf), 1, "treequeue")
    return near.select("user_id", "offset", F.col("rnk").cast("int").alias("rnk"), "series_id", F.round("distance", 4).alias("distance"))


@query("stream_late", f"SELECT w.* FROM ({_window_sql(24, 24)}) w, (SELECT max(ts) - INTERVAL 1 HOUR AS mark FROM events) WHERE window_end <= mark")
def stream_late(spark, sf):
    """Rows later than the watermark are dropped, windows come out when it has passed their end."""
    e = C.table(spark, sf, "events")
    late = e.orderBy("ts").limit(100).withColumn("event_id", F.col("event_id") + 1_000_000_000)
    return streams.run_to_table(streams.windowed(_arriving(spark, sf, late), "24 hours"), "late")
