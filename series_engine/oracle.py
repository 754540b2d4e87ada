"""DuckDB forms of the collections, workloads and brute-force answers."""

from __future__ import annotations

from .functions.breakpoints import breakpoints, cubic_breakpoints, regions
from .sources.collections import gaussian_sql

EMB = "SELECT vec_id AS series_id, embedding::DOUBLE[] AS v FROM embeddings"


def reduced(v: str, n: int) -> str:
    """Means of ``n`` stretches of the list ``v``."""
    lo, hi = f"(s * len({v}))", f"((s + 1) * len({v}))"
    a, b = f"({lo} // {n})", f"(({hi} + {n - 1}) // {n})"
    return f"list_transform(range(0, {n}), lambda s: (list_sum({v}[{a} + 1 : {b}]) - {v}[{a} + 1] * ({lo} - {a} * {n}) / {n}.0 - {v}[{b}] * ({b} * {n} - {hi}) / {n}.0) * {n} / len({v}))"


DOC = f"SELECT doc_id AS series_id, {reduced('w', 64)} AS v FROM (SELECT doc_id, list_transform(string_split(text, ' '), lambda x: length(x)::DOUBLE) AS w FROM documents WHERE text IS NOT NULL)"


def windows(source: str, key: str, order: str, value: str, n: int, stride: int) -> str:
    return f"""SELECT {key}::BIGINT * 1000000 + pos - {n} AS series_id, {key}::BIGINT AS source, pos - {n} AS "offset", v FROM (
      SELECT {key}, row_number() OVER (PARTITION BY {key} ORDER BY {order}) AS pos,
             list({value}::DOUBLE) OVER (PARTITION BY {key} ORDER BY {order} ROWS BETWEEN {n - 1} PRECEDING AND CURRENT ROW) AS v
      FROM ({source})) WHERE pos >= {n} AND (pos - {n}) % {stride} = 0"""


def events(n: int = 32, stride: int = 1) -> str:
    return windows("SELECT * FROM events", "user_id", "ts, event_id", "value", n, stride)


def supplier(n: int = 256, stride: int = 1) -> str:
    order = "l_shipdate, l_orderkey, l_linenumber, l_partkey"
    walk = f"""SELECT *, sum(c) OVER (PARTITION BY l_suppkey ORDER BY {order} ROWS UNBOUNDED PRECEDING) AS walk FROM (
      SELECT *, l_extendedprice - avg(l_extendedprice) OVER (PARTITION BY l_suppkey) AS c FROM lineitem)"""
    return windows(walk, "l_suppkey", order, "walk", n, stride)


def z(v: str = "v") -> str:
    return f"CASE WHEN list_stddev_pop({v}) > 1e-12 THEN list_transform({v}, lambda x: (x - list_avg({v})) / list_stddev_pop({v})) ELSE list_transform({v}, lambda x: 0.0::DOUBLE) END"


def noisy(series: str, every: int, sigma: float, salt: int = 5) -> str:
    noise = gaussian_sql("query_id * 1000 + i - 1", salt)
    return f"SELECT query_id, list_transform(zz, lambda x, i: x + {sigma!r} * {noise}) AS v FROM (SELECT series_id AS query_id, {z()} AS zz FROM ({series}) WHERE series_id % {every} = 0)"


def pairs(series: str, queries: str) -> str:
    return f"""s AS MATERIALIZED (SELECT series_id, {z()} AS z FROM ({series})), q AS MATERIALIZED (SELECT query_id, {z()} AS z FROM ({queries})),
      d AS (SELECT query_id, series_id, list_distance(q.z, s.z) AS d FROM s, q)"""


def ranked(series: str, queries: str, k: int) -> str:
    return f"WITH {pairs(series, queries)}, r AS (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY round(d * d, 9), series_id)::INTEGER AS rnk, series_id, d FROM d QUALIFY rnk <= {k})"


def knn(series: str, queries: str, k: int) -> str:
    return ranked(series, queries, k) + " SELECT query_id, rnk, series_id, round(d, 4) AS distance FROM r"


def means(n: int, w: int, v: str = "z") -> str:
    step = n // w
    return f"list_transform(range(0, {w}), lambda i: list_avg({v}[i * {step} + 1 : i * {step} + {step}]))"


def literal(values) -> str:
    return "[" + ", ".join(repr(float(x)) if abs(x) != float("inf") else f"'{x}'::DOUBLE" for x in values) + "]::DOUBLE[]"


def symbols(m: str, encoder: str = "table") -> str:
    edges = breakpoints(256) if encoder == "table" else cubic_breakpoints(256)
    return f"list_transform({m}, lambda m: len(list_filter({literal(edges)}, lambda e: e <= m))::INTEGER)"


def bound(n: int, w: int, mode: str) -> str:
    """Squared bound of ``m`` (means of the query) and ``s`` (symbols of the series)."""
    low, high = regions(256, mode)
    return f"list_sum(list_transform(range(1, {w + 1}), lambda i: pow(greatest(0, ({literal(low)})[s[i] + 1] - m[i], m[i] - ({literal(high)})[s[i] + 1]), 2))) * {n / w!r}"
