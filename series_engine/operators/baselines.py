"""Scans the index is compared with, and the brute-force form that tests trust."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.distance import ed2, real_distances, real_distances_abandoning
from ..functions.summarize import matrix, z_batch, znormalize
from ..plans.search import RESULT, _batch, local_top


def _queries(queries: DataFrame, n: int, normalise: bool) -> tuple[np.ndarray, np.ndarray]:
    rows = queries.select("query_id", "values").orderBy("query_id").collect()
    x = np.array([r["values"] for r in rows], np.float64).reshape(len(rows), n)
    return np.array([r["query_id"] for r in rows], np.int64), z_batch(x) if normalise and len(rows) else x


def _finish(found: DataFrame, ids: np.ndarray, k: int) -> DataFrame:
    w = Window.partitionBy("qi").orderBy(F.round("d2", 9), "series_id")
    names = F.array(*[F.lit(int(i)).cast("long") for i in ids])
    return found.withColumn("rnk", F.row_number().over(w)).where(F.col("rnk") <= k).select(F.get(names, "qi").alias("query_id"), "rnk", "series_id", F.sqrt("d2").alias("distance"))


def pool_scan(series: DataFrame, queries: DataFrame, n: int, k: int = 1, block: int = 16, reorder: bool = True, normalise: bool = True) -> DataFrame:
    """Every partition scans with early-abandoning distances and gives its k best; one merge at the end.

    ``reorder``: the query's points of largest magnitude are compared first.
    """
    ids, zq = _queries(queries, n, normalise)
    if not len(ids):
        return series.sparkSession.createDataFrame([], RESULT)
    orders = [np.argsort(-np.abs(q), kind="stable") if reorder else None for q in zq]

    def kernel(batches):
        best = [(np.zeros(0, np.int64), np.zeros(0)) for _ in ids]
        for batch in batches:
            if not batch.num_rows:
                continue
            x = matrix(batch.column("values"), n)
            z, own = (z_batch(x) if normalise else x), batch.column("series_id").to_numpy()
            for i, q in enumerate(zq):
                old_ids, old = best[i]
                limit = old.max() if len(old) >= k else np.inf
                d2 = real_distances(z, q) if limit == np.inf else real_distances_abandoning(z, q, limit, block, orders[i])
                near = np.flatnonzero(np.isfinite(d2))
                all_ids, all_d = np.concatenate([old_ids, own[near]]), np.concatenate([old, d2[near]])
                top = local_top(all_ids, all_d, k)
                best[i] = all_ids[top], all_d[top]
        yield _batch([(i, *b) for i, b in enumerate(best)])

    return _finish(series.select("series_id", "values").mapInArrow(kernel, "qi int, series_id long, d2 double"), ids, k)


def solo_scan(series: DataFrame, queries: DataFrame, n: int, k: int = 1, **options) -> DataFrame:
    """The same scan by one task."""
    return pool_scan(series.coalesce(1), queries, n, k, **options)


def device_scan(series: DataFrame, queries: DataFrame, n: int, k: int = 1, batch_rows: int = 8192, normalise: bool = True) -> DataFrame:
    """All distances of a batch as one dense product, no pruning; the k best get their exact distance."""
    ids, zq = _queries(queries, n, normalise)
    if not len(ids):
        return series.sparkSession.createDataFrame([], RESULT)
    sq = (zq * zq).sum(axis=1)

    def kernel(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, batch_rows):
                some = batch.slice(at, batch_rows)
                x = matrix(some.column("values"), n)
                z, own = (z_batch(x) if normalise else x), some.column("series_id").to_numpy()
                rough = sq[:, None] + (z * z).sum(axis=1)[None] - 2 * zq @ z.T
                parts = []
                for i in range(len(ids)):
                    border = np.partition(rough[i], min(k, len(z)) - 1)[min(k, len(z)) - 1]
                    near = np.flatnonzero(rough[i] <= border + 1e-6 * (1 + abs(border)))
                    d2 = real_distances(z[near], zq[i])
                    top = local_top(own[near], d2, k)
                    parts.append((i, own[near][top], d2[top]))
                yield _batch(parts)

    return _finish(series.select("series_id", "values").mapInArrow(kernel, "qi int, series_id long, d2 double"), ids, k)


def brute_force(series: DataFrame, queries: DataFrame, k: int = 1, normalise: bool = True) -> DataFrame:
    """Queries broadcast (a stated set) against all series, ranked by a window; column expressions only."""
    z = znormalize(F.col("values")) if normalise else F.col("values")
    q = queries.select("query_id", z.alias("_q"))
    s = series.select("series_id", z.alias("_z"))
    d = s.crossJoin(F.broadcast(q)).select("query_id", "series_id", ed2(F.col("_z"), F.col("_q")).alias("d2"))
    w = Window.partitionBy("query_id").orderBy(F.round("d2", 9), "series_id")
    return d.withColumn("rnk", F.row_number().over(w)).where(F.col("rnk") <= k).select("query_id", "rnk", "series_id", F.sqrt("d2").alias("distance"))
