"""Series collections over the given tables, and generated ones.

Each is ``series_id long, values array<double>`` (some with ``label``), all series of one length.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("series_id"), F.col("embedding").cast("array<double>").alias("values"), "label")


def sliding_windows(points: DataFrame, key: str, order: list[str], value: str, n: int, stride: int = 1) -> DataFrame:
    """``points`` -> ``source, offset, series_id, values``: windows of ``n`` points per key in the given order.

    One shuffle by key; a window is the list of the current and the ``n - 1`` points before it.
    """
    w = Window.partitionBy(key).orderBy(*order)
    rows = points.select(F.col(key).cast("long").alias(key), *[c for c in order if c != key], F.col(value).cast("double").alias("_v"))
    rows = rows.withColumn("_at", F.row_number().over(w)).withColumn("values", F.collect_list("_v").over(w.rowsBetween(-(n - 1), 0)))
    full = rows.where((F.col("_at") >= n) & ((F.col("_at") - n) % stride == 0))
    return full.select(F.col(key).alias("source"), (F.col("_at") - n).cast("long").alias("offset"), (F.col(key) * 1_000_000 + F.col("_at") - n).cast("long").alias("series_id"), "values")


STRETCH = 4096  # windows that start in a stretch


def cut_series(points: DataFrame, key: str, order: list[str], value: str, n: int) -> DataFrame:
    """``points`` -> ``source, start, points``: the points of a key in the given order, cut where every ``STRETCH``-th window starts.

    A stretch ends with the points of its last window, so a point stands in two stretches at most, not in ``n`` windows.
    """
    step = max(STRETCH, n)
    order = [c for c in order if c != key]
    at = F.row_number().over(Window.partitionBy("_source").orderBy(*order)) - 1
    rows = points.select(F.col(key).cast("long").alias("_source"), *order, F.col(value).cast("double").alias("_v"))
    rows = rows.select(F.col("_source").alias("source"), at.alias("_at"), "_v")
    own = F.expr(f"_at div {step}")
    both = (own > 0) & (F.col("_at") % step < n - 1)
    rows = rows.withColumn("_stretch", F.explode(F.when(both, F.array(own - 1, own)).otherwise(F.array(own))))
    cut = rows.groupBy("source", "_stretch").agg(F.sort_array(F.collect_list(F.struct("_at", "_v"))).alias("_points"))
    return cut.where(F.size("_points") >= n).select("source", (F.col("_stretch") * step).alias("start"), F.col("_points._v").alias("points"))


def slide(batches, n: int, stride: int = 1, every: int = 1, most: int = 1 << 21):
    """Batches of stretches -> ``source, offset, series_id, values`` as arrays, at most about ``most`` points of windows at a time.

    ``every``: only windows whose id it divides.
    """
    import numpy as np
    import pyarrow as pa

    def put(found):
        source, offset, ids, x = zip(*found)
        return np.concatenate(source), np.concatenate(offset), np.concatenate(ids), np.concatenate(x)

    found, held = [], 0
    for batch in batches:
        column = batch.column("points")
        column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
        flat = column.flatten()
        if column.null_count or flat.null_count or batch.column("source").null_count:
            raise ValueError("a point or its key is null; see clean()")
        v, edges = flat.to_numpy(zero_copy_only=False), column.offsets.to_numpy() - column.offsets[0].as_py()
        if not np.isfinite(v).all():
            raise ValueError("a point is not finite; see clean()")
        for source, start, lo, hi in zip(batch.column("source").to_pylist(), batch.column("start").to_pylist(), edges, edges[1:]):
            offset = np.arange(start, start + hi - lo - n + 1)
            ids = source * 1_000_000 + offset
            some = (offset % stride == 0) & (ids % every == 0)
            windows = np.lib.stride_tricks.sliding_window_view(v[lo:hi], n)
            for at in range(0, len(offset), max(1, most // n)):
                own = at + np.flatnonzero(some[at : at + max(1, most // n)])
                if not len(own):
                    continue
                if held and held + len(own) * n > most:
                    yield put(found)
                    found, held = [], 0
                found.append((np.full(len(own), source), offset[own], ids[own], windows[own]))
                held += len(own) * n
    if found:
        yield put(found)


def windows(cut: DataFrame, n: int, stride: int = 1, every: int = 1) -> DataFrame:
    """The windows of ``cut_series`` as rows, as ``sliding_windows`` gives them; ``every``: only those whose id it divides."""
    import numpy as np
    import pyarrow as pa

    def kernel(batches):
        for source, offset, ids, x in slide(batches, n, stride, every):
            edges = pa.array(np.arange(len(x) + 1, dtype=np.int32) * n)
            yield pa.record_batch([pa.array(source), pa.array(offset), pa.array(ids), pa.ListArray.from_arrays(edges, pa.array(x.ravel()))], names=["source", "offset", "series_id", "values"])

    return cut.mapInArrow(kernel, "source long, offset long, series_id long, values array<double>")


def supplier_points(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, str, list[str], str]:
    """Running sums of centred prices per supplier, a random-walk stand-in; with the names of key, order and value."""
    order = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey"]
    li = table(spark, sf_dir, "lineitem").select("l_suppkey", *order, "l_extendedprice")
    mean = F.avg("l_extendedprice").over(Window.partitionBy("l_suppkey"))
    w = Window.partitionBy("l_suppkey").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return li.withColumn("_c", F.col("l_extendedprice") - mean).withColumn("walk", F.sum("_c").over(w)), "l_suppkey", order, "walk"


def event_points(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, str, list[str], str]:
    return table(spark, sf_dir, "events"), "user_id", ["ts", "event_id"], "value"


def supplier_walk(spark: SparkSession, sf_dir: str, n: int = 256, stride: int = 1) -> DataFrame:
    return sliding_windows(*supplier_points(spark, sf_dir), n, stride)


def event_windows(spark: SparkSession, sf_dir: str, n: int = 32, stride: int = 1) -> DataFrame:
    return sliding_windows(*event_points(spark, sf_dir), n, stride)


def reduced(values, n: int):
    """Means of ``n`` equally long stretches of an array of any length of 1 or more; border points are shared out."""
    from ..functions.summarize import let

    def stretch(v, m, s):
        lo, hi = s * m, (s + 1) * m  # in n-ths of a point
        a, b = F.floor(lo / n).cast("int"), F.ceil(hi / n).cast("int")
        inner = F.aggregate(F.slice(v, a + 1, b - a), F.lit(0.0), lambda t, x: t + x)
        return (inner - F.get(v, a) * (lo - a * n) / n - F.get(v, b - 1) * (b * n - hi) / n) * n / m

    return let(values, lambda v: let(F.size(v), lambda m: F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda s: stretch(v, m, s))))


def document_shapes(spark: SparkSession, sf_dir: str, n: int = 64) -> DataFrame:
    """Lengths of all words of a text, reduced to ``n`` means; a null text has no series."""
    words = F.transform(F.split("text", " "), lambda x: F.length(x).cast("double"))
    return table(spark, sf_dir, "documents").where("text IS NOT NULL").select(F.col("doc_id").alias("series_id"), reduced(words, n).alias("values"))


def page_series(spark: SparkSession, sf_dir: str, n: int = 64) -> DataFrame:
    """Lengths of text between all tags of a page, reduced to ``n`` means."""
    gaps = F.transform(F.split("html", "<[^>]*>"), lambda x: F.length(x).cast("double"))
    return table(spark, sf_dir, "pages").where("html IS NOT NULL").select(F.col("page_id").alias("series_id"), reduced(gaps, n).alias("values"))


def hashed_sample(df: DataFrame, key: str, share: float, salt: int) -> DataFrame:
    """About ``share`` of the rows, chosen by a hash of their key: the same rows wherever and however often it runs."""
    return df.where(uniform(F.col(key), salt) < share)


def uniform(key, salt: int):
    """Uniform (0, 1) from integers, by congruences that any SQL can repeat."""
    x = F.pmod(key * 7919 + salt * 104729 + 12345, F.lit(2147483647))
    for _ in range(2):
        x = F.pmod(x * 48271 + 11, F.lit(2147483647))
    return (x + 0.5) / 2147483647.0


def gaussian(key, salt: int):
    return F.sqrt(-2 * F.log(uniform(key, salt))) * F.cos(2 * math.pi * uniform(key, salt + 1))


def uniform_sql(key: str, salt: int) -> str:
    x = f"(({key}) * 7919 + {salt * 104729 + 12345}) % 2147483647"
    for _ in range(2):
        x = f"(({x}) * 48271 + 11) % 2147483647"
    return f"((({x}) + 0.5) / 2147483647.0)"


def gaussian_sql(key: str, salt: int) -> str:
    return f"sqrt(-2 * ln({uniform_sql(key, salt)})) * cos({2 * math.pi!r} * {uniform_sql(key, salt + 1)})"


def random_walks(spark: SparkSession, count: int, n: int = 256, seed: int = 1) -> DataFrame:
    """Cumulative sums of Gaussian steps, every point a function of ``(series, position, seed)``."""
    steps = F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda i: gaussian(F.col("id") * n + i, seed * 16))
    return spark.range(count).select(F.col("id").alias("series_id"), _running(steps).alias("values"))


def _running(steps):
    return F.aggregate(steps, F.array().cast("array<double>"), lambda acc, x: F.concat(acc, F.array(F.coalesce(F.try_element_at(acc, F.lit(-1)), F.lit(0.0)) + x)))


def drifting_walks(series: DataFrame, n: int, seed: int = 1) -> DataFrame:
    """As ``random_walks``, a walk per given series of ``n`` points: its points are added to the steps."""
    steps = F.transform("values", lambda x, i: x + gaussian(F.col("series_id") * n + i, seed * 16))
    return series.select("series_id", _running(steps).alias("values"))


def walks(spark: SparkSession, count: int, n: int = 256, seed: int = 1) -> DataFrame:
    """As ``random_walks``, in Arrow batches: for large collections."""
    import numpy as np
    import pyarrow as pa

    def uniform_of(key, salt):
        x = (key * 7919 + salt * 104729 + 12345) % 2147483647
        for _ in range(2):
            x = (x * 48271 + 11) % 2147483647
        return (x + 0.5) / 2147483647.0

    def kernel(batches):
        for batch in batches:
            ids = batch.column("id").to_numpy()
            key = ids[:, None] * n + np.arange(n)
            steps = np.sqrt(-2 * np.log(uniform_of(key, seed * 16))) * np.cos(2 * np.pi * uniform_of(key, seed * 16 + 1))
            offsets = pa.array(np.arange(len(ids) + 1, dtype=np.int32) * n)
            yield pa.record_batch([pa.array(ids), pa.ListArray.from_arrays(offsets, pa.array(np.cumsum(steps, axis=1).ravel()))], names=["series_id", "values"])

    return spark.range(count).mapInArrow(kernel, "series_id long, values array<double>")


def noisy_members(series: DataFrame, every: int, sigma: float, salt: int = 5) -> DataFrame:
    """Query workload: every ``every``-th member, its z-normalised values plus noise of deviation ``sigma``."""
    from ..functions.summarize import znormalize

    some = series.where(F.col("series_id") % every == 0).select(F.col("series_id").alias("query_id"), znormalize(F.col("values")).alias("values"))
    return some.select("query_id", F.transform("values", lambda x, i: x + sigma * gaussian(F.col("query_id") * 1000 + i, salt)).alias("values"))


def external_queries(spark: SparkSession, count: int, n: int, seed: int = 99) -> DataFrame:
    return random_walks(spark, count, n, seed).select(F.col("series_id").alias("query_id"), "values")


def clean(series: DataFrame, n: int, on_bad: str = "drop") -> DataFrame:
    """Rows with ``n`` finite points; ``on_bad``: drop the others, fail on them, or mark them in ``bad`` (quarantine)."""
    v = F.col("values")
    bad = v.isNull() | (F.size(v) != n) | F.exists(v, lambda x: x.isNull() | F.isnan(x.cast("double")) | (F.abs(x.cast("double")) == float("inf")))
    bad = F.coalesce(bad, F.lit(True))
    if on_bad == "drop":
        return series.where(~bad)
    if on_bad == "quarantine":
        return series.withColumn("bad", bad)
    if on_bad == "fail":
        return series.where(F.when(bad, F.raise_error(F.lit("a series is null, of another length, or not finite")).cast("boolean")).otherwise(True))
    raise ValueError(on_bad)
