"""Cost and accuracy measures."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.breakpoints import MODES, regions
from ..functions.distance import SLACK, ed2, gap_table, lbd2, node_bounds
from ..functions.summarize import paa, znormalize
from .index import SeriesIndex
from .queues import PAIRS, slackened, stretches
from .search import Queries, in_blocks, seed
from .tiles import GROUP

WORDS = 64  # words that are looked at together
TASK_SERIES = 1 << 17  # series of a task's words, about

@in_blocks
def unpruned(index: SeriesIndex, queries: DataFrame, modes: tuple[str, ...] = MODES, k: int = 1) -> DataFrame:
    """``mode, query_id, unpruned, share``: series whose bound doesn't exceed the seed distance."""
    import pyarrow as pa

    m = index.meta
    q = Queries.of(queries, m.n, m.w, m.normalise)
    best, _ = seed(index, q, k)
    limits = best.limits()
    upto = slackened(limits)

    def kernel(batches):
        """Words as they stand in the leaves, a few at a time: the region around them rules out most queries for all of them, the others get their bounds at once."""
        total = np.zeros((len(modes), len(q)), np.int64)
        for batch in stretches(batches, PAIRS // WORDS):
            words = np.frombuffer(b"".join(batch.column("word").to_pylist()), np.uint8).reshape(-1, m.w)
            series, first, last = batch.column("series").to_numpy(), words.min(axis=0, initial=255), words.max(axis=0, initial=0)
            for t, mode in enumerate(modes if len(words) else ()):
                low, high = regions(m.cardinality, mode)
                # a region's outer borders, also where the borders of the raw cubic don't ascend
                lowest, highest = np.minimum.accumulate(low[::-1])[::-1][first], np.maximum.accumulate(high)[last]
                gap = np.maximum(0, np.maximum(lowest - q.paa, q.paa - highest))
                some = np.flatnonzero((gap * gap).sum(axis=1) * (m.n / m.w) <= upto)
                for at in range(0, len(some), GROUP):
                    own = some[at : at + GROUP]
                    total[t, own] += (node_bounds(q.paa[own], low[words], high[words], m.n) <= upto[own, None]) @ series
        for t, mode in enumerate(modes):
            yield pa.record_batch([pa.array([mode] * len(q)), pa.array(q.ids), pa.array(total[t])], names=["mode", "query_id", "unpruned"])

    # stated, as few bytes of words make many pairs: partitions put together by size would be one task
    parts = max(4 * index.spark.sparkContext.defaultParallelism, -(-m.count // TASK_SERIES))
    words = index.summary.groupBy("leaf", "word").agg(F.count("*").alias("series")).repartitionByRange(parts, "leaf").sortWithinPartitions("leaf")
    rows = words.select("word", "series").mapInArrow(kernel, "mode string, query_id long, unpruned long")
    return rows.groupBy("mode", "query_id").agg(F.sum("unpruned").alias("unpruned")).withColumn("share", F.col("unpruned") / m.count)


def admissibility(series: DataFrame, queries: DataFrame, n: int, w: int, mode: str, encoder: str = "table") -> DataFrame:
    """``mode, pairs, violations``: bounds above the real distance. Queries are a stated set."""
    from ..functions.summarize import symbols

    z = series.select("series_id", znormalize(F.col("values")).alias("z")).withColumn("word", symbols(paa(F.col("z"), n, w), 256, encoder))
    q = queries.select("query_id", znormalize(F.col("values")).alias("q")).withColumn("means", paa(F.col("q"), n, w))
    pairs = z.crossJoin(F.broadcast(q)).select(lbd2(F.col("means"), F.col("word"), n, w, mode).alias("l"), ed2(F.col("z"), F.col("q")).alias("d"))
    return pairs.agg(F.lit(mode).alias("mode"), F.count("*").alias("pairs"), F.sum((F.col("l") > F.col("d") * (1 + SLACK) + SLACK).cast("long")).alias("violations"))


def tightness(series: DataFrame, queries: DataFrame, n: int, w: int, mode: str = "table") -> DataFrame:
    """Mean share of the real distance that the bound reaches."""
    from ..functions.summarize import symbols

    z = series.select(znormalize(F.col("values")).alias("z")).withColumn("word", symbols(paa(F.col("z"), n, w)))
    q = queries.select(znormalize(F.col("values")).alias("q")).withColumn("means", paa(F.col("q"), n, w))
    pairs = z.crossJoin(F.broadcast(q)).select(lbd2(F.col("means"), F.col("word"), n, w, mode).alias("l"), ed2(F.col("z"), F.col("q")).alias("d"))
    return pairs.where("d > 0").agg(F.round(F.avg(F.sqrt(F.col("l") / F.col("d"))), 4).alias("tightness"))


def exactness(result: DataFrame, brute: DataFrame) -> DataFrame:
    """Rows that only one of the two has; 0 for an exact method."""
    a, b = (x.select("query_id", "rnk", "series_id") for x in (result, brute))
    return a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count("*").alias("differences"))


def recall(result: DataFrame, brute: DataFrame) -> DataFrame:
    hit = brute.join(result.select("query_id", "series_id").withColumn("hit", F.lit(1)), ["query_id", "series_id"], "left")
    return hit.agg(F.avg(F.coalesce("hit", F.lit(0)).cast("double")).alias("recall"))


def distance_ratio(result: DataFrame, brute: DataFrame) -> DataFrame:
    """Mean of answered over true distance, rank by rank."""
    both = result.select("query_id", "rnk", F.col("distance").alias("d")).join(brute.select("query_id", "rnk", "distance"), ["query_id", "rnk"])
    return both.where("distance > 1e-9").agg(F.avg(F.col("d") / F.col("distance")).alias("ratio"))


def timed(run, repeats: int = 3) -> dict[str, float]:
    """Mean seconds and relative spread of ``run()`` counted to its end."""
    took = []
    for _ in range(repeats):
        at = time.perf_counter()
        out = run()
        if isinstance(out, DataFrame):
            out.write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - at)
    mean = sum(took) / len(took)
    return {"mean": mean, "spread": (max(took) - min(took)) / mean if mean else 0.0}


def bound_seconds(index: SeriesIndex, queries: DataFrame, repeats: int = 3) -> DataFrame:
    """``mode, seconds``: bounds of all series by borders looked up in the table, and by borders computed from the cubic."""
    import pyarrow as pa

    from ..functions.breakpoints import breakpoints, fit_cubic

    m = index.meta
    q = next(Queries.blocks(queries, m.n, m.w, m.normalise))
    edges = np.concatenate([[-np.inf], breakpoints(m.cardinality), [np.inf]])
    a, b = fit_cubic(m.cardinality)
    half, top = (m.cardinality - 2) / 2, m.cardinality - 1

    def cubic(s: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        x = s - 1 - half
        low, high = (a * x * x + b) * x, (a * (x + 1) * (x + 1) + b) * (x + 1)
        return np.where(s == 0, -np.inf, low), np.where(s == top, np.inf, high)

    def kernel(borders):
        def run(batches):
            total = 0.0
            for batch in batches:
                s = np.frombuffer(b"".join(batch.column("word").to_pylist()), np.uint8).reshape(-1, m.w).astype(np.int64)
                for mean in q.paa:
                    low, high = borders(s)
                    gap = np.maximum(0, np.maximum(low - mean, mean - high))
                    total += float((gap * gap).sum())
            yield pa.record_batch([pa.array([total])], names=["total"])

        return run

    rows = []
    for name, borders in (("table", lambda s: (edges[s], edges[s + 1])), ("cubic", cubic)):
        rows.append((name, timed(lambda f=borders: index.summary.select("word").mapInArrow(kernel(f), "total double"), repeats)["mean"]))
    return index.spark.createDataFrame(rows, "mode string, seconds double")


def rows_scanned(df: DataFrame) -> int:
    """Rows that the Parquet scans of ``df`` give to its plan, after skipping; runs it."""
    plan = df._jdf.queryExecution().executedPlan()
    df._jdf.queryExecution().toRdd().count()
    todo, total = [plan], 0
    while todo:
        p = todo.pop()
        if p.nodeName().startswith("AdaptiveSparkPlan"):
            todo.append(p.executedPlan())
            continue
        if p.nodeName().startswith("Scan parquet"):
            total += p.metrics().apply("numOutputRows").value()
        if "QueryStage" in p.nodeName():
            todo.append(p.plan())
        children = p.children()
        todo += [children.apply(i) for i in range(children.size())]
    return total


def transfer_seconds(size: float, bytes_per_second: float = 10e9) -> float:
    """Time to ship so many bytes, at a bus of 10 GB/s unless told otherwise."""
    return size / bytes_per_second


def servable_bytes(memory: float, n: int = 256, w: int = 16, point_bytes: int = 4) -> float:
    """Bytes of points whose words fit in a memory of this size."""
    return memory / w * n * point_bytes


def early_stopping(paa_q: np.ndarray, words: np.ndarray, n: int, limit: float) -> dict[str, int]:
    """Segments evaluated by bounds that stop at the limit, and by those that don't."""
    from ..functions.distance import word_bounds_stopping

    _, stopped, evaluated = word_bounds_stopping(gap_table(paa_q[None], n, "table", 256)[0], words, limit)
    return {"evaluated": evaluated, "all": words.size, "stopped": int(stopped.sum())}
