"""SQL names for the summaries and distances: built-in expressions as temporary SQL functions where SQL can say
them, Arrow batches for the rest."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from .breakpoints import encoder_edges, regions


def register(spark: SparkSession, n: int, w: int, cardinality: int = 256, index_path: str | None = None) -> None:
    """``se_znorm(values)``, ``se_paa(values)``, ``se_ed2(a, b)`` as SQL; ``se_word(means)``, ``se_lbd2(means, word)`` and the
    grouped ``se_nearest(id, d2)`` and ``se_topk(id, d2, k)`` as Arrow batches; ``se_windows(values, n, stride)`` and, over a
    saved index, ``se_knn(values, k)`` as table functions."""
    step = n // w
    spark.sql(
        """CREATE OR REPLACE TEMPORARY FUNCTION se_znorm(v ARRAY<DOUBLE>) RETURNS ARRAY<DOUBLE> RETURN
           transform(v, x -> coalesce(try_divide(x - aggregate(v, 0D, (s, y) -> s + y) / size(v),
             sqrt(aggregate(transform(v, y -> pow(y - aggregate(v, 0D, (s, u) -> s + u) / size(v), 2)), 0D, (s, y) -> s + y) / size(v))), 0D))"""
    )
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION se_paa(v ARRAY<DOUBLE>) RETURNS ARRAY<DOUBLE> RETURN transform(sequence(0, {w - 1}), i -> aggregate(slice(v, i * {step} + 1, {step}), 0D, (s, x) -> s + x) / {step})")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION se_ed2(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, x) -> s + x)")
    edges = encoder_edges(cardinality, "table")
    low, high = regions(cardinality)

    @F.pandas_udf("array<int>")
    def se_word(means: pd.Series) -> pd.Series:
        return pd.Series([np.searchsorted(edges, m, side="right").tolist() for m in means])

    @F.pandas_udf("double")
    def se_lbd2(means: pd.Series, word: pd.Series) -> pd.Series:
        p, s = np.stack(means), np.stack(word).astype(int)
        gap = np.maximum(0, np.maximum(low[s] - p, p - high[s]))
        return pd.Series((gap * gap).sum(axis=1) * (n / w))

    @F.pandas_udf("long")
    def se_nearest(ids: pd.Series, d2: pd.Series) -> int:
        return int(ids.iloc[np.lexsort((ids, np.round(d2, 9)))[0]])

    @F.pandas_udf("array<long>")
    def se_topk(ids: pd.Series, d2: pd.Series, k: pd.Series) -> list:
        return ids.iloc[np.lexsort((ids, np.round(d2, 9)))[: int(k.iloc[0])]].tolist()

    for f in (se_word, se_lbd2, se_nearest, se_topk):
        spark.udf.register(f.__name__ if hasattr(f, "__name__") else f.func.__name__, f)

    @F.udtf(returnType="offset int, values array<double>")
    class Windows:
        def eval(self, values, size: int, stride: int):
            for at in range(0, len(values) - size + 1, stride):
                yield at, values[at : at + size]

    spark.udtf.register("se_windows", Windows)
    if index_path:
        spark.udtf.register("se_knn", _knn_over(index_path, n))


def _knn_over(index_path: str, n: int):
    """``se_knn(values, k)`` over a saved index whose points fit in a task's memory: a convenience for small collections."""

    @F.udtf(returnType="rnk int, series_id long, distance double")
    class Knn:
        def __init__(self):
            self.points = None

        def eval(self, values, k: int):
            from .summarize import z_batch

            if self.points is None:
                import pyarrow.dataset as ds

                t = ds.dataset(f"{index_path}/raw", partitioning="hive").to_table(columns=["series_id", "z"])
                self.points = t.column("series_id").to_numpy(), t.column("z").combine_chunks().flatten().to_numpy().reshape(-1, n)
            ids, z = self.points
            d2 = ((z - z_batch(np.array([values], float))) ** 2).sum(axis=1)
            for rank, i in enumerate(np.lexsort((ids, np.round(d2, 9)))[:k]):
                yield rank + 1, int(ids[i]), float(np.sqrt(d2[i]))

    return Knn
