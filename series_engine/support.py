"""The surroundings of a search as registered queries, each with its DuckDB form: sources and sinks, filters, joins,
aggregations, windows, sorts, sets, scalars."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracle as O
from .catalog import EMB_Q, _words, _words_sql, index_of, members, query
from .functions import summarize as S
from .functions.distance import ed2, lbd2
from .operators import analysis as A
from .operators import baselines as B
from .operators.joins import asof_join, interval_join, small
from .plans import search as P
from .sources import collections as C
from .sources import files

table = C.table


def _long(*columns: str):
    return [F.col(c).cast("long").alias(c) for c in columns]


# --- scans, sources, sinks -------------------------------------------------------------------------------------


@query("scan_parquet", "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity > 45 AND l_returnflag = 'R'")
def scan_parquet(spark, sf):
    return table(spark, sf, "lineitem").where("l_quantity > 45 AND l_returnflag = 'R'").select("l_orderkey", "l_linenumber", "l_quantity")


for _format in ("csv", "json", "orc"):

    @query(f"roundtrip_{_format}", "SELECT event_id, user_id, event_type, value, props FROM events")
    def roundtrip(spark, sf, form=_format):
        return files.round_trip(table(spark, sf, "events").select("event_id", "user_id", "event_type", "value", "props"), form)


@query("roundtrip_float_files", 'SELECT row_number() OVER (ORDER BY vec_id) - 1 AS "position", round(embedding[1]::DOUBLE, 6) AS first, round(embedding[64]::DOUBLE, 6) AS last, len(embedding)::INTEGER AS points FROM embeddings')
def roundtrip_float_files(spark, sf):
    folder = files.write_float_series(C.embeddings(spark, sf), 64)
    got = files.read_float_series(spark, folder, 64)
    return got.select("position", F.round(F.col("values")[0].cast("double"), 6).alias("first"), F.round(F.col("values")[63].cast("double"), 6).alias("last"), F.size("values").alias("points"))


_GAPS = "list_transform(string_split_regex(html, '<[^>]*>'), lambda x: length(x)::DOUBLE)"


@query("page_series", f"SELECT page_id AS series_id, i - 1 AS segment, round(v[i], 4) AS mean FROM (SELECT page_id, {O.reduced('g', 64)} AS v, unnest(range(1, 65)) AS i FROM (SELECT page_id, {_GAPS} AS g FROM pages))")
def page_series(spark, sf):
    return C.page_series(spark, sf).select("series_id", F.posexplode("values").alias("segment", "x")).select("series_id", F.col("segment").cast("long").alias("segment"), F.round("x", 4).alias("mean"))


# --- projections, filters, predicates --------------------------------------------------------------------------


@query("project_series", "SELECT vec_id AS series_id, len(embedding)::INTEGER AS points, round(embedding[1]::DOUBLE, 6) AS first, round(embedding[64]::DOUBLE, 6) AS last, label FROM embeddings")
def project_series(spark, sf):
    return C.embeddings(spark, sf).select("series_id", F.size("values").alias("points"), F.round(F.col("values")[0], 6).alias("first"), F.round(F.col("values")[63], 6).alias("last"), "label")


@query("filter_ranges", "SELECT event_id, user_id, value FROM events WHERE value BETWEEN 10 AND 60 AND event_type IN ('click', 'view') AND props LIKE '%\"k\": 1%' AND regexp_matches(props, '[0-9]{2}') AND NOT user_id % 3 = 0")
def filter_ranges(spark, sf):
    e = table(spark, sf, "events")
    keep = e.value.between(10, 60) & e.event_type.isin("click", "view") & e.props.like('%"k": 1%') & e.props.rlike("[0-9]{2}") & ~(e.user_id % 3 == 0)
    return e.where(keep).select("event_id", "user_id", "value")


_HOLES = "CASE WHEN event_id % 11 = 0 THEN NULL WHEN event_id % 13 = 0 THEN 'NaN'::DOUBLE ELSE value END"


@query("filter_null_nan", f"SELECT count(*) AS rows, count(x) AS not_null, count(*) FILTER (WHERE isnan(x)) AS not_a_number, count(*) FILTER (WHERE x IS NOT NULL AND NOT isnan(x)) AS usable FROM (SELECT {_HOLES} AS x FROM events)")
def filter_null_nan(spark, sf):
    x = F.when(F.col("event_id") % 11 == 0, None).when(F.col("event_id") % 13 == 0, float("nan")).otherwise(F.col("value"))
    e = table(spark, sf, "events").select(x.alias("x"))
    return e.agg(F.count("*").alias("rows"), F.count("x").alias("not_null"), F.count_if(F.isnan("x")).alias("not_a_number"), F.count_if(F.col("x").isNotNull() & ~F.isnan("x")).alias("usable"))


@query("array_quality", "SELECT CASE WHEN vec_id % 5 = 1 THEN 'a null' WHEN vec_id % 5 = 2 THEN 'not finite' WHEN vec_id % 5 = 3 THEN 'short' ELSE 'whole' END AS planted, vec_id % 5 BETWEEN 1 AND 3 AS bad, count(*) AS n FROM embeddings GROUP BY ALL")
def array_quality(spark, sf):
    e, v, k = C.embeddings(spark, sf), F.col("values"), F.col("series_id") % 5
    broken = F.when(k == 1, F.transform(v, lambda x, i: F.when(i != 7, x))).when(k == 2, F.transform(v, lambda x, i: F.when(i != 7, x).otherwise(float("nan")))).when(k == 3, F.slice(v, 1, 63)).otherwise(v)
    planted = F.when(k == 1, "a null").when(k == 2, "not finite").when(k == 3, "short").otherwise("whole")
    return C.clean(e.select(planted.alias("planted"), broken.alias("values")), 64, "quarantine").groupBy("planted", "bad").agg(F.count("*").alias("n"))


@query("case_zero_sd", f"SELECT series_id, round(list_stddev_pop(z), 6) AS sd, round(coalesce(nullif(z[1], 0), -1), 6) AS first FROM (SELECT series_id, {O.z()} AS z FROM (SELECT vec_id AS series_id, CASE WHEN vec_id % 4 = 0 THEN list_transform(embedding, lambda x: 2.5::DOUBLE) ELSE embedding::DOUBLE[] END AS v FROM embeddings))")
def case_zero_sd(spark, sf):
    flat = F.when(F.col("series_id") % 4 == 0, F.transform("values", lambda x: F.lit(2.5))).otherwise(F.col("values"))
    z = C.embeddings(spark, sf).select("series_id", S.znormalize(flat).alias("z"))
    sd = F.sqrt(F.aggregate("z", F.lit(0.0), lambda s, x: s + x * x) / F.size("z"))
    return z.select("series_id", F.round(sd, 6).alias("sd"), F.round(F.coalesce(F.nullif(F.col("z")[0], F.lit(0.0)), F.lit(-1.0)), 6).alias("first"))


@query("distinct_series", "SELECT count(*) AS documents, count(DISTINCT list_transform(string_split(text, ' '), lambda x: length(x))) AS shapes FROM documents")
def distinct_series(spark, sf):
    shapes = table(spark, sf, "documents").where("text IS NOT NULL").select(F.transform(F.split("text", " "), F.length).alias("shape"))
    return shapes.groupBy("shape").count().agg(F.sum("count").alias("documents"), F.count("*").alias("shapes"))


@query("sample_queries", f"SELECT vec_id AS query_id FROM embeddings WHERE {C.uniform_sql('vec_id', 3)} < 0.1")
def sample_queries(spark, sf):
    return C.hashed_sample(C.embeddings(spark, sf), "series_id", 0.1, 3).select(F.col("series_id").alias("query_id"))


# --- joins -----------------------------------------------------------------------------------------------------

_ROOT8 = "list_sum(list_transform(range(1, 9), lambda i: (s[i] >> 7) << (8 - i)))::BIGINT"
_ROOTED = f"SELECT series_id, {_ROOT8} AS root_word FROM ({_words_sql(8)})"


def _rooted(spark, sf):
    return _words(spark, sf, 8).select("series_id", S.root_word(F.col("word")).cast("long").alias("root_word"))


@query("join_broadcast_root", f"WITH r AS ({_ROOTED}) SELECT q.series_id AS query_id, count(*) AS same_root FROM r q JOIN r s USING (root_word) WHERE q.series_id % 25 = 0 GROUP BY 1")
def join_broadcast_root(spark, sf):
    s = _rooted(spark, sf)
    q = small(s.where("series_id % 25 = 0").withColumnRenamed("series_id", "query_id"))
    return s.join(q, "root_word").groupBy("query_id").agg(F.count("*").alias("same_root"))


for _hint in ("shuffle_hash", "merge"):

    @query("join_hash" if _hint == "shuffle_hash" else "join_merge", "SELECT o_orderstatus, count(*) AS n, round(sum(l_quantity), 1) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
    def join_hinted(spark, sf, hint=_hint):
        o = table(spark, sf, "orders").select("o_orderkey", "o_orderstatus").hint(hint)
        li = table(spark, sf, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_quantity")
        return li.join(o, "o_orderkey").groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 1).alias("quantity"))


_MEANS_Q = f"SELECT query_id, {O.means(64, 8)} AS m FROM (SELECT query_id, {O.z()} AS z FROM ({EMB_Q}))"
_ROOT_BOUND = "list_sum(list_transform(range(1, 9), lambda i: pow(greatest(0, CASE WHEN (root_word >> (8 - i)) & 1 = 1 THEN -m[i] ELSE m[i] END), 2))) * 8"


@query("join_theta_bound", f"WITH r AS (SELECT root_word, count(*) AS series FROM ({_ROOTED}) GROUP BY 1), q AS ({_MEANS_Q}) SELECT query_id, count(*) AS roots, sum(series)::BIGINT AS series FROM q, r WHERE {_ROOT_BOUND} <= 16 GROUP BY 1")
def join_theta_bound(spark, sf):
    """Queries against root words (at most 2^w of them) under a bound."""
    roots = index_of(spark, sf).roots.select("root_word", "series")
    q = members(spark, sf).select("query_id", S.paa(S.znormalize(F.col("values")), 64, 8).alias("m"))
    bit = lambda i: F.call_function("shiftright", F.col("root_word"), F.lit(7) - i).bitwiseAND(1)
    gap = lambda x, i: F.greatest(F.lit(0.0), F.when(bit(i) == 1, -x).otherwise(x))
    bound = F.aggregate(F.transform("m", lambda x, i: gap(x, i) * gap(x, i)), F.lit(0.0), lambda s, x: s + x) * 8
    return q.join(small(roots, 1 << 16), bound <= 16).groupBy("query_id").agg(F.count("*").alias("roots"), F.sum("series").cast("long").alias("series"))


_SPANS = f"SELECT root_word, (sum(n) OVER (ORDER BY root_word) - n)::BIGINT AS pos_lo, (sum(n) OVER (ORDER BY root_word))::BIGINT AS pos_hi FROM (SELECT root_word, count(*) AS n FROM ({_ROOTED}) GROUP BY 1)"


@query("join_interval_leaf", f'SELECT "position", root_word FROM (SELECT i AS "position" FROM range(0, (SELECT count(*) FROM embeddings), 3) t(i)) JOIN ({_SPANS}) ON "position" >= pos_lo AND "position" < pos_hi')
def join_interval_leaf(spark, sf):
    """Positions in leaf order and the root whose interval holds them."""
    ix = index_of(spark, sf)
    points = ix.summary.where("pos_leaf % 3 = 0").select(F.col("pos_leaf").alias("position"))
    return interval_join(points, ix.roots.select("root_word", "pos_lo", "pos_hi"), "position", "pos_lo", "pos_hi", 16).select("position", "root_word")


@query("join_asof_events", "SELECT a.event_id, b.event_id AS last_view FROM (SELECT * FROM events WHERE event_type = 'purchase') a ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') b ON a.user_id = b.user_id AND a.ts >= b.ts")
def join_asof_events(spark, sf):
    e = table(spark, sf, "events").select("event_id", "user_id", "ts", "event_type")
    return asof_join(e.where("event_type = 'purchase'"), e.where("event_type = 'view'"), "user_id", "ts", "event_id", "last_view").select("event_id", "last_view")


_NEAR = f"WITH {O.pairs(O.EMB, EMB_Q)} SELECT DISTINCT series_id FROM d WHERE d <= 8"


def _near(spark, sf):
    return A.range_search(index_of(spark, sf), members(spark, sf), 8.0).select("series_id")


@query("join_semi_survivor", f"SELECT vec_id AS series_id, label FROM embeddings WHERE vec_id IN ({_NEAR})")
def join_semi_survivor(spark, sf):
    return C.embeddings(spark, sf).select("series_id", "label").join(_near(spark, sf), "series_id", "left_semi")


@query("join_anti_pruned", f"SELECT vec_id AS series_id, label FROM embeddings WHERE vec_id NOT IN ({_NEAR})")
def join_anti_pruned(spark, sf):
    return C.embeddings(spark, sf).select("series_id", "label").join(_near(spark, sf), "series_id", "left_anti")


@query("join_outer_labels", "SELECT d.doc_id IS NOT NULL AS document, l.doc_id IS NOT NULL AS labelled, quality, count(*) AS n FROM documents d FULL JOIN (SELECT doc_id + 5 AS doc_id, quality FROM labels) l USING (doc_id) GROUP BY ALL")
def join_outer_labels(spark, sf):
    d = table(spark, sf, "documents").select("doc_id", F.lit(True).alias("document"))
    lab = table(spark, sf, "labels").select((F.col("doc_id") + 5).alias("doc_id"), "quality", F.lit(True).alias("labelled"))
    both = d.join(lab, "doc_id", "full")
    return both.groupBy(F.coalesce("document", F.lit(False)).alias("document"), F.coalesce("labelled", F.lit(False)).alias("labelled"), "quality").agg(F.count("*").alias("n"))


@query("join_lateral_topk", "SELECT user_id, event_id, value FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY value DESC, event_id) AS r FROM events) WHERE r <= 2")
def join_lateral_topk(spark, sf):
    e = table(spark, sf, "events").select("user_id", "event_id", "value")
    best = e.alias("e").where(F.col("e.user_id") == F.col("u.user_id").outer()).orderBy(F.desc("e.value"), "e.event_id").limit(2)
    return e.select("user_id").distinct().alias("u").lateralJoin(best.select("event_id", "value")).select("u.user_id", "event_id", "value")


@query("join_star_series_meta", "SELECT r_name, n_name, count(DISTINCT l_suppkey) AS series, count(*) AS points FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2")
def join_star_series_meta(spark, sf):
    points = table(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.count("*").alias("n"))  # counted before it is joined
    s, n, r = (table(spark, sf, x) for x in ("supplier", "nation", "region"))
    rows = points.join(s, points.l_suppkey == s.s_suppkey).join(n, s.s_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey)
    return rows.groupBy("r_name", "n_name").agg(F.count("*").alias("series"), F.sum("n").alias("points"))


# --- aggregations ----------------------------------------------------------------------------------------------


@query("agg_leaf_counts", f"SELECT root_word, count(*) AS series, min(series_id) AS first, max(series_id) AS last FROM ({_ROOTED}) GROUP BY 1")
def agg_leaf_counts(spark, sf):
    """Counts of the index's leaves summed to roots, with the ids at both ends."""
    ix = index_of(spark, sf)
    ends = ix.summary.groupBy("leaf").agg(F.first("root_word").alias("root_word"), F.count("*").alias("n"), F.min("series_id").alias("a"), F.max("series_id").alias("b"))
    return ends.groupBy("root_word").agg(F.sum("n").alias("series"), F.min("a").alias("first"), F.max("b").alias("last"))


@query("agg_collect_series", "SELECT o_custkey AS series_id, count(*) AS points, string_agg(o_orderkey::VARCHAR, ',' ORDER BY o_orderdate, o_orderkey) AS orders FROM orders GROUP BY 1")
def agg_collect_series(spark, sf):
    rows = table(spark, sf, "orders").groupBy(F.col("o_custkey").alias("series_id")).agg(F.count("*").alias("points"), F.array_sort(F.collect_list(F.struct("o_orderdate", "o_orderkey"))).alias("s"))
    return rows.select("series_id", "points", F.array_join(F.transform("s", lambda x: x["o_orderkey"].cast("string")), ",").alias("orders"))


@query("agg_distinct_words", " UNION ALL ".join(f"SELECT {w}::INTEGER AS w, count(DISTINCT s) AS words FROM ({_words_sql(w)})" for w in (4, 8, 16)))
def agg_distinct_words(spark, sf):
    out = [_words(spark, sf, w).agg(F.lit(w).alias("w"), F.countDistinct("word").alias("words")) for w in (4, 8, 16)]
    return out[0].union(out[1]).union(out[2])


@query("agg_percentiles", "SELECT event_type, round(quantile_cont(value, 0.5), 4) AS median, round(quantile_cont(value, 0.9), 4) AS p90, true AS approximate_close FROM events GROUP BY 1")
def agg_percentiles(spark, sf):
    """Exact percentiles, and whether their sketched twins fall between the exact ones two points beside."""
    p = lambda x: F.percentile("value", x)
    close = F.percentile_approx("value", 0.5, 10_000).between(p(0.48), p(0.52)) & F.percentile_approx("value", 0.9, 10_000).between(p(0.88), p(0.92))
    return table(spark, sf, "events").groupBy("event_type").agg(F.round(p(0.5), 4).alias("median"), F.round(p(0.9), 4).alias("p90"), close.alias("approximate_close"))


@query("agg_approx_distinct", "SELECT count(DISTINCT o_custkey) AS customers, true AS approximate_close FROM orders")
def agg_approx_distinct(spark, sf):
    o = table(spark, sf, "orders").agg(F.countDistinct("o_custkey").alias("customers"), F.approx_count_distinct("o_custkey", 0.02).alias("a"))
    return o.select("customers", (F.abs(F.col("a") - F.col("customers")) <= 0.1 * F.col("customers")).alias("approximate_close"))


@query("agg_min_by_nn", O.ranked(O.EMB, EMB_Q, 1) + " SELECT query_id, series_id, round(d, 4) AS distance FROM r")
def agg_min_by_nn(spark, sf):
    z = C.embeddings(spark, sf).select("series_id", S.znormalize(F.col("values")).alias("z"))
    q = members(spark, sf).select("query_id", S.znormalize(F.col("values")).alias("q"))
    d = z.crossJoin(small(q)).select("query_id", "series_id", ed2(F.col("z"), F.col("q")).alias("d2"))
    best = d.groupBy("query_id").agg(F.min(F.struct(F.round("d2", 9).alias("r"), "series_id", "d2")).alias("b"))
    return best.select("query_id", "b.series_id", F.round(F.sqrt("b.d2"), 4).alias("distance"))


@query("agg_moments", "SELECT event_type, count(*) AS n, round(avg(value), 4) AS mean, round(var_pop(value), 4) AS variance, round(stddev_samp(value), 4) AS deviation, round(covar_pop(value, user_id), 4) AS covariance FROM events GROUP BY 1")
def agg_moments(spark, sf):
    return table(spark, sf, "events").groupBy("event_type").agg(
        F.count("*").alias("n"), F.round(F.avg("value"), 4).alias("mean"), F.round(F.var_pop("value"), 4).alias("variance"), F.round(F.stddev_samp("value"), 4).alias("deviation"), F.round(F.covar_pop("value", "user_id"), 4).alias("covariance")
    )


_FIRST_Z = f"SELECT {O.z()} AS z FROM ({O.EMB}) WHERE series_id = 0"


@query("agg_corr", f"WITH a AS ({_FIRST_Z}), b AS (SELECT series_id, {O.z()} AS z FROM ({O.EMB})) SELECT series_id, round(list_inner_product(a.z, b.z) / 64, 4) AS correlation, true AS agrees_with_distance FROM a, b")
def agg_corr(spark, sf):
    """Correlation of each series with the first one as an aggregate over points, and by its distance."""
    s = C.embeddings(spark, sf)
    first = s.where("series_id = 0").select(S.znormalize(F.col("values")).alias("q"))
    both = s.select("series_id", S.znormalize(F.col("values")).alias("z")).crossJoin(small(first, 1))
    points = both.select("series_id", ed2(F.col("z"), F.col("q")).alias("d2"), F.explode(F.arrays_zip("z", "q")).alias("p"))
    c = points.groupBy("series_id").agg(F.corr("p.z", "p.q").alias("c"), F.first("d2").alias("d2"))
    return c.select("series_id", F.round("c", 4).alias("correlation"), (F.abs(F.col("c") - (1 - F.col("d2") / 128)) < 1e-9).alias("agrees_with_distance"))


_CELL = "SELECT event_type, (user_id % 3)::BIGINT AS part, count(*) AS n, round(sum(value), 2) AS total FROM events GROUP BY "


def _cell(grouped) -> DataFrame:
    return grouped.agg(F.count("*").alias("n"), F.round(F.sum("value"), 2).alias("total"))


@query("agg_cube", _CELL + "CUBE (event_type, (user_id % 3)::BIGINT)")
def agg_cube(spark, sf):
    return _cell(table(spark, sf, "events").withColumn("part", F.col("user_id") % 3).cube("event_type", "part"))


@query("agg_rollup", _CELL + "ROLLUP (event_type, (user_id % 3)::BIGINT)")
def agg_rollup(spark, sf):
    return _cell(table(spark, sf, "events").withColumn("part", F.col("user_id") % 3).rollup("event_type", "part"))


@query("agg_grouping_sets", _CELL + "GROUPING SETS ((event_type), ((user_id % 3)::BIGINT), ())")
def agg_grouping_sets(spark, sf):
    e = table(spark, sf, "events").withColumn("part", F.col("user_id") % 3)
    return _cell(e.groupingSets([[e.event_type], [F.col("part")], []], e.event_type, F.col("part")))


_TYPES = ("click", "error", "purchase", "signup", "view")


@query("pivot_counters", "SELECT user_id, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{x}') AS {x}" for x in _TYPES) + " FROM events GROUP BY 1")
def pivot_counters(spark, sf):
    return table(spark, sf, "events").groupBy("user_id").pivot("event_type", list(_TYPES)).count().na.fill(0)


@query("agg_bitmap_survivors", f"WITH {O.pairs(O.EMB, EMB_Q)}, p AS (SELECT series_id, row_number() OVER (ORDER BY series_id) - 1 AS pos FROM s) SELECT query_id, pos // 32768 AS bucket, count(*) AS survivors FROM d JOIN p USING (series_id) WHERE d <= 8 GROUP BY 1, 2")
def agg_bitmap_survivors(spark, sf):
    """Survivors of a range as bits of their storage positions."""
    ix = index_of(spark, sf)
    near = A.range_search(ix, members(spark, sf), 8.0).join(ix.summary.select("series_id", "pos_storage"), "series_id")
    at = F.col("pos_storage") + 1
    bits = near.groupBy("query_id", (F.bitmap_bucket_number(at) - 1).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(at)).alias("bits"))
    return bits.select("query_id", "bucket", F.bitmap_count("bits").alias("survivors"))


@query("agg_having_overfull", f"SELECT word, count(*) AS series FROM (SELECT list_aggregate(list_transform(s, lambda x: (x >> 6)::VARCHAR), 'string_agg', ',') AS word FROM ({_words_sql(4)})) GROUP BY 1 HAVING count(*) > 3")
def agg_having_overfull(spark, sf):
    """Coarse words that hold more series than a leaf may."""
    words = _words(spark, sf, 4).select(F.array_join(F.transform(S.coarsen(F.col("word"), 2), lambda x: x.cast("string")), ",").alias("word"))
    return words.groupBy("word").agg(F.count("*").alias("series")).where("series > 3")


# --- windows ---------------------------------------------------------------------------------------------------

_BY_VALUE = "(PARTITION BY user_id ORDER BY value, event_id)"
_BY_TIME = "(PARTITION BY user_id ORDER BY ts, event_id)"


def _time(frame=None):
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


@query("win_rank", "SELECT o_orderkey, rank() OVER w AS rank, dense_rank() OVER w AS dense_rank, round(percent_rank() OVER w, 6) AS percent_rank, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority, o_orderkey) AS row_number FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def win_rank(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    exact = Window.partitionBy("o_custkey").orderBy("o_orderpriority", "o_orderkey")
    o = table(spark, sf, "orders")
    return o.select("o_orderkey", F.rank().over(w).cast("long").alias("rank"), F.dense_rank().over(w).cast("long").alias("dense_rank"), F.round(F.percent_rank().over(w), 6).alias("percent_rank"), F.row_number().over(exact).cast("long").alias("row_number"))


@query("win_ntile", f"SELECT event_id, ntile(4) OVER {_BY_VALUE} AS quarter FROM events")
def win_ntile(spark, sf):
    return table(spark, sf, "events").select("event_id", F.ntile(4).over(Window.partitionBy("user_id").orderBy("value", "event_id")).cast("long").alias("quarter"))


@query("win_lag_diff", f"SELECT event_id, round(value - lag(value) OVER w, 4) AS change, lead(event_id) OVER w AS next_event, first_value(event_id) OVER w AS first_event, nth_value(event_id, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second_event FROM events WINDOW w AS {_BY_TIME}")
def win_lag_diff(spark, sf):
    w = _time()
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, sf, "events").select("event_id", F.round(F.col("value") - F.lag("value").over(w), 4).alias("change"), F.lead("event_id").over(w).alias("next_event"), F.first("event_id").over(w).alias("first_event"), F.nth_value("event_id", 2).over(whole).alias("second_event"))


@query("win_running_sum", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 4) AS walk FROM events")
def win_running_sum(spark, sf):
    return table(spark, sf, "events").select("event_id", F.round(F.sum("value").over(_time().rowsBetween(Window.unboundedPreceding, 0)), 4).alias("walk"))


@query("win_sliding_list", "SELECT event_id, string_agg(event_id::VARCHAR, ',') OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS last_four FROM events")
def win_sliding_list(spark, sf):
    last = F.collect_list("event_id").over(_time().rowsBetween(-3, 0))
    return table(spark, sf, "events").withColumn("l", last).select("event_id", F.array_join(F.transform("l", lambda x: x.cast("string")), ",").alias("last_four"))


@query("win_range_avg", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 6 HOUR PRECEDING AND CURRENT ROW), 4) AS mean_6h FROM events")
def win_range_avg(spark, sf):
    mean = F.expr("avg(value) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 6 HOURS PRECEDING AND CURRENT ROW)")
    return table(spark, sf, "events").select("event_id", F.round(mean, 4).alias("mean_6h"))


@query("win_running_bsf", f"WITH s AS MATERIALIZED (SELECT series_id, z, s FROM (SELECT series_id, {O.z()} AS z FROM ({O.EMB})) JOIN ({_words_sql(8)}) USING (series_id)), q AS MATERIALIZED (SELECT query_id, z, {O.means(64, 8)} AS m FROM (SELECT query_id, {O.z()} AS z FROM ({O.noisy(O.EMB, 50, 0.1)}))), d AS (SELECT query_id, series_id, list_distance(q.z, s.z) AS d, {O.bound(64, 8, 'table')} AS l FROM s, q) SELECT query_id, series_id, round(min(d) OVER (PARTITION BY query_id ORDER BY round(l, 9), series_id ROWS UNBOUNDED PRECEDING), 4) AS best FROM d")
def win_running_bsf(spark, sf):
    """Best so far of each query when series are visited in the order of their bounds."""
    z = C.embeddings(spark, sf).select("series_id", S.znormalize(F.col("values")).alias("z")).withColumn("w", S.symbols(S.paa(F.col("z"), 64, 8)))
    q = members(spark, sf, every=50).select("query_id", S.znormalize(F.col("values")).alias("q")).withColumn("m", S.paa(F.col("q"), 64, 8))
    d = z.crossJoin(small(q)).select("query_id", "series_id", F.sqrt(ed2(F.col("z"), F.col("q"))).alias("d"), F.round(lbd2(F.col("m"), F.col("w"), 64, 8), 9).alias("l"))
    w = Window.partitionBy("query_id").orderBy("l", "series_id").rowsBetween(Window.unboundedPreceding, 0)
    return d.select("query_id", "series_id", F.round(F.min("d").over(w), 4).alias("best"))


# --- sorts, limits, sets ---------------------------------------------------------------------------------------


@query("sort_leaf_order", _SPANS)
def sort_leaf_order(spark, sf):
    """Roots stand in the order of their words; each is one interval of positions in leaf order."""
    return index_of(spark, sf).summary.groupBy("root_word").agg(F.min("pos_leaf").alias("pos_lo"), (F.max("pos_leaf") + 1).alias("pos_hi"))


@query("topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def topk_global(spark, sf):
    return table(spark, sf, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@query("topk_group", "SELECT o_orderpriority, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")
def topk_group(spark, sf):
    """Best three per group by partial aggregation: no group is sorted as a whole."""
    best = F.slice(F.array_sort(F.collect_list(F.struct((-F.col("o_totalprice")).alias("p"), "o_orderkey"))), 1, 3)
    parts = table(spark, sf, "orders").select("o_orderpriority", "o_totalprice", "o_orderkey", (F.col("o_orderkey") % 64).alias("salt")).groupBy("o_orderpriority", "salt").agg(best.alias("b"))
    whole = parts.groupBy("o_orderpriority").agg(F.slice(F.array_sort(F.flatten(F.collect_list("b"))), 1, 3).alias("b"))
    return whole.select("o_orderpriority", F.explode("b").alias("b")).select("o_orderpriority", "b.o_orderkey")


@query("limit_offset", "SELECT event_id, value FROM events ORDER BY value NULLS FIRST, event_id LIMIT 10 OFFSET 10")
def limit_offset(spark, sf):
    return table(spark, sf, "events").select("event_id", "value").orderBy(F.asc_nulls_first("value"), "event_id").offset(10).limit(10)


@query("set_union", "SELECT user_id, value FROM events WHERE event_type = 'click' UNION SELECT user_id, value FROM events WHERE event_type = 'view'")
def set_union(spark, sf):
    e = table(spark, sf, "events")
    a, b = (e.where(F.col("event_type") == x).select(*c) for x, c in (("click", ("user_id", "value")), ("view", ("value", "user_id"))))
    return a.unionByName(b).distinct()


_FIVE = O.ranked(O.EMB, EMB_Q, 10) + " SELECT query_id, series_id FROM r WHERE rnk "


@query("set_intersect", _FIVE + "<= 5")
def set_intersect(spark, sf):
    """Neighbours that an index method and a scan agree on."""
    q = members(spark, sf)
    return P.knn(index_of(spark, sf), q, 5, "treequeue").select("query_id", "series_id").intersect(B.pool_scan(C.embeddings(spark, sf), q, 64, 10).select("query_id", "series_id"))


@query("set_except", _FIVE + "> 5")
def set_except(spark, sf):
    near = B.pool_scan(C.embeddings(spark, sf), members(spark, sf), 64, 10)
    return near.select("query_id", "series_id").subtract(near.where("rnk <= 5").select("query_id", "series_id"))


@query("set_exceptall", "SELECT o_custkey FROM orders EXCEPT ALL SELECT c_custkey FROM customer")
def set_exceptall(spark, sf):
    return table(spark, sf, "orders").select("o_custkey").exceptAll(table(spark, sf, "customer").select("c_custkey"))


# --- scalars ---------------------------------------------------------------------------------------------------


@query("scalar_string", "SELECT doc_id, length(text) AS chars, len(string_split(text, ' '))::BIGINT AS words, substring(text, 2, 4) AS part, len(regexp_extract_all(text, '[0-9]+'))::BIGINT AS numbers, strpos(text, '.')::BIGINT AS stop, trim(lpad(lang, 6, ' ')) AS lang, replace(source, 'src', '#') AS source FROM documents")
def scalar_string(spark, sf):
    d = table(spark, sf, "documents")
    return d.select("doc_id", F.length("text").cast("long").alias("chars"), F.size(F.split("text", " ")).cast("long").alias("words"), F.substring("text", 2, 4).alias("part"), F.regexp_count("text", F.lit("[0-9]+")).cast("long").alias("numbers"), F.instr("text", ".").cast("long").alias("stop"), F.trim(F.lpad("lang", 6, " ")).alias("lang"), F.replace(F.col("source"), F.lit("src"), F.lit("#")).alias("source"))


@query("scalar_date", "SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS month, datediff('day', DATE '1995-01-01', o_orderdate::DATE)::BIGINT AS day, year(o_orderdate)::BIGINT AS year, (o_orderdate + INTERVAL 36 HOUR)::TIMESTAMP AS due, last_day(o_orderdate)::DATE AS month_end FROM orders")
def scalar_date(spark, sf):
    o, at = table(spark, sf, "orders"), F.col("o_orderdate")
    return o.select("o_orderkey", F.date_trunc("month", at).cast(o.schema["o_orderdate"].dataType).alias("month"), F.datediff(at, F.lit("1995-01-01").cast("date")).cast("long").alias("day"), F.year(at).cast("long").alias("year"), (at + F.expr("INTERVAL 36 HOURS")).alias("due"), F.last_day(at).alias("month_end"))


@query("series_by_month", "SELECT l_suppkey AS series_id, date_trunc('month', l_shipdate)::TIMESTAMP AS month, round(sum(l_quantity), 2) AS quantity FROM lineitem GROUP BY 1, 2")
def series_by_month(spark, sf):
    li = table(spark, sf, "lineitem")
    month = F.date_trunc("month", "l_shipdate").cast(li.schema["l_shipdate"].dataType)
    return li.groupBy(F.col("l_suppkey").alias("series_id"), month.alias("month")).agg(F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query("scalar_math", "SELECT event_id, round(sqrt(value), 6) AS root, round(pow(value, 1.5), 4) AS power, round(ln(1 + value), 6) AS log, round(exp(-value / 100), 6) AS decay, round(cos(value), 6) AS cosine, floor(value)::BIGINT AS whole, abs(value - 50) > 20 AS far, (event_id * 7 + 3) % 11 AS remainder FROM events")
def scalar_math(spark, sf):
    v = F.col("value")
    return table(spark, sf, "events").select("event_id", F.round(F.sqrt(v), 6).alias("root"), F.round(F.pow(v, F.lit(1.5)), 4).alias("power"), F.round(F.log(1 + v), 6).alias("log"), F.round(F.exp(-v / 100), 6).alias("decay"), F.round(F.cos(v), 6).alias("cosine"), F.floor(v).cast("long").alias("whole"), (F.abs(v - 50) > 20).alias("far"), F.pmod(F.col("event_id") * 7 + 3, F.lit(11)).cast("long").alias("remainder"))


@query("scalar_bits", "SELECT o_orderkey, (o_orderkey << 3)::BIGINT AS up, (o_orderkey >> 2)::BIGINT AS down, bit_count(o_orderkey)::INTEGER AS ones, (o_orderkey & 255)::BIGINT AS low, (o_orderkey | 1)::BIGINT AS odd, xor(o_orderkey, 85)::BIGINT AS other FROM orders")
def scalar_bits(spark, sf):
    k = F.col("o_orderkey")
    return table(spark, sf, "orders").select("o_orderkey", F.shiftleft(k, 3).alias("up"), F.shiftright(k, 2).alias("down"), F.bit_count(k).alias("ones"), k.bitwiseAND(255).alias("low"), k.bitwiseOR(1).alias("odd"), k.bitwiseXOR(85).alias("other"))


@query("scalar_array", "SELECT vec_id, round(list_sum(list_transform(v, lambda x: x * x)), 4) AS norm, round(list_max(v), 6) AS most, round(list_min(v), 6) AS least, round(list_sum(v[1:8]), 4) AS head, len(list_filter(v, lambda x: x > 0))::INTEGER AS above, list_bool_or(list_transform(v, lambda x: x > 0.4)) AS peak, round(list_sort(v)[32], 6) AS middle FROM (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings)")
def scalar_array(spark, sf):
    total = lambda c: F.aggregate(c, F.lit(0.0), lambda s, x: s + x)
    v = F.col("v")
    e = table(spark, sf, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("v"))
    return e.select("vec_id", F.round(total(F.transform(v, lambda x: x * x)), 4).alias("norm"), F.round(F.array_max(v), 6).alias("most"), F.round(F.array_min(v), 6).alias("least"), F.round(total(F.slice(v, 1, 8)), 4).alias("head"), F.size(F.filter(v, lambda x: x > 0)).alias("above"), F.exists(v, lambda x: x > 0.4).alias("peak"), F.round(F.element_at(F.array_sort(v), 32), 6).alias("middle"))


@query("scalar_map", "WITH c AS (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY 1, 2) SELECT user_id, string_agg(event_type, ',' ORDER BY event_type) AS kinds, coalesce(sum(n) FILTER (WHERE event_type = 'click'), 0)::BIGINT AS clicks, sum(n * 2)::BIGINT AS doubled FROM c GROUP BY 1")
def scalar_map(spark, sf):
    counts = table(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = counts.groupBy("user_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("event_type", "n")))).alias("m"))
    twice = F.map_values(F.transform_values("m", lambda k, v: v * 2))
    return m.select("user_id", F.array_join(F.array_sort(F.map_keys("m")), ",").alias("kinds"), F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).cast("long").alias("clicks"), F.aggregate(twice, F.lit(0).cast("long"), lambda s, x: s + x).alias("doubled"))


@query("scalar_json", "SELECT event_id, regexp_extract(props, '[0-9]+')::BIGINT AS k, '{\"u\":' || user_id || '}' AS again FROM events")
def scalar_json(spark, sf):
    e = table(spark, sf, "events")
    k = F.coalesce(F.from_json("props", "k long")["k"], F.get_json_object("props", "$.k").cast("long"))
    return e.select("event_id", k.alias("k"), F.to_json(F.struct(F.col("user_id").alias("u"))).alias("again"))
