"""Candidate leaves: found by a flat scan or by descent, dealt to queues, popped in the order of their bounds."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.distance import SLACK, node_bounds, node_edges
from ..sources.scratch import materialize

KEY = 17  # characters of a root's key; every further one is a split
_LEAF = ["series", "pos_lo", "pos_hi", "chunk_lo", "chunk_hi"]
LEAF_BOUNDS = "qi int, leaf string, lbd2 double, series long, pos_lo long, pos_hi long, chunk_lo int, chunk_hi int"


PAIRS = 1 << 20  # of queries and rows that a task looks at together


def stretches(batches, queries: int):
    """The batches in stretches of rows that make at most ``PAIRS`` pairs with so many queries."""
    for batch in batches:
        step = max(1, PAIRS // max(1, queries))
        for lo in range(0, batch.num_rows, step):
            yield batch.slice(lo, step)


def slackened(limits: np.ndarray) -> np.ndarray:
    return limits * (1 + SLACK) + SLACK


def _regions(batch: pa.RecordBatch, w: int) -> tuple[np.ndarray, np.ndarray]:
    prefix, bits = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint8).reshape(-1, w).astype(int) for c in ("prefix", "bits"))
    return prefix, bits


def leaf_bounds(index, q, limits: np.ndarray, mode: str = "table", least: int | None = None) -> DataFrame:
    """Every leaf is looked at: ``qi, leaf, lbd2`` and the leaf's place, of leaves within the limits.

    ``least``: instead so many leaves of least bound of each task's; each holds a series at least.
    """
    m = index.meta

    def rows(batch, i, j, bound):
        take = pa.array(j)
        return pa.record_batch([pa.array(i.astype(np.int32)), batch.column("leaf").take(take), pa.array(bound), *(batch.column(c).take(take) for c in _LEAF)], names=["qi", "leaf", "lbd2", *_LEAF])

    def within(batches):
        for batch in stretches(batches, len(q)):
            bound = node_bounds(q.paa, *node_edges(*_regions(batch, m.w), mode, m.cardinality), m.n)
            i, j = np.nonzero(bound <= slackened(limits)[:, None])
            yield rows(batch, i, j, bound[i, j])

    def nearest(batches):
        seen, count = [], 0
        best, at = np.zeros((len(q), 0)), np.zeros((len(q), 0), np.int64)
        for batch in stretches(batches, len(q) << 2):
            bound = node_bounds(q.paa, *node_edges(*_regions(batch, m.w), mode, m.cardinality), m.n)
            best = np.hstack([best, bound])
            at = np.hstack([at, np.broadcast_to(np.arange(count, count + batch.num_rows), bound.shape)])
            seen.append(batch)
            count += batch.num_rows
            if best.shape[1] > least:
                keep = np.argpartition(best, least - 1, axis=1)[:, :least]
                best, at = np.take_along_axis(best, keep, 1), np.take_along_axis(at, keep, 1)
        if not count:
            return
        held = pa.Table.from_batches(seen).combine_chunks().to_batches()[0]
        i = np.repeat(np.arange(len(q)), best.shape[1])
        for lo in range(0, len(i), 1 << 17):
            some = slice(lo, lo + (1 << 17))
            yield rows(held, i[some], at.ravel()[some], best.ravel()[some])

    return index.leaves.mapInArrow(within if least is None else nearest, LEAF_BOUNDS)


def pairs_of_leaves(index, q, limits: np.ndarray, mode: str = "table") -> int:
    """Pairs of queries and series in leaves within the limits; a task sends one number."""
    m = index.meta

    def kernel(batches):
        total = 0
        for batch in stretches(batches, len(q) << 3):
            bound = node_bounds(q.paa, *node_edges(*_regions(batch, m.w), mode, m.cardinality), m.n)
            total += int((bound <= slackened(limits)[:, None]).sum(axis=0) @ batch.column("series").to_numpy())
        yield pa.record_batch([pa.array([total], pa.int64())], names=["pairs"])

    return index.leaves.mapInArrow(kernel, "pairs long").agg(F.sum("pairs")).first()[0] or 0


def descend(index, q, limits: np.ndarray, mode: str = "table") -> tuple[DataFrame, DataFrame]:
    """The same leaves, from the roots down level by level: children are looked at only for queries that reach their parent.

    -> the leaves, and ``qi, nodes``: bounds of nodes that each query cost.
    """
    m = index.meta
    nodes = index.nodes.select("node", "kind", "prefix", "bits", (F.length("node") - KEY).alias("depth"), F.expr("substring(node, 1, length(node) - 1)").alias("parent"))

    def kernel(batches):
        for batch in stretches(batches, m.w):
            low, high = node_edges(*_regions(batch, m.w), mode, m.cardinality)
            qi = batch.column("qi").to_numpy()
            gap = np.maximum(0, np.maximum(low - q.paa[qi], q.paa[qi] - high))
            bound = (gap * gap).sum(axis=1) * (m.n / m.w)
            keep = pa.array(bound <= slackened(limits)[qi])
            yield pa.record_batch([batch.column("qi"), batch.column("node"), batch.column("kind"), pa.array(bound), keep], names=["qi", "node", "kind", "lbd2", "active"])

    everyone = index.spark.range(len(q)).select(F.col("id").cast("int").alias("qi"))  # a block of queries
    reached = nodes.where("depth = 0").crossJoin(F.broadcast(everyone))
    levels = []
    depth = 0
    while True:
        level = materialize(reached.select("qi", "node", "kind", "prefix", "bits").mapInArrow(kernel, "qi int, node string, kind string, lbd2 double, active boolean"), f"level-{depth}")
        levels.append(level)
        inner = level.where("active AND kind = 'inner'").select("qi", F.col("node").alias("parent"))
        if inner.isEmpty():
            break
        depth += 1
        reached = nodes.where(F.col("depth") == depth).join(inner, "parent")
    seen = levels[0]
    for level in levels[1:]:
        seen = seen.unionByName(level)
    leaves = seen.where("active AND kind = 'leaf'").select("qi", F.col("node").alias("leaf"), "lbd2").join(index.leaves.select("leaf", *_LEAF), "leaf")
    return leaves.select("qi", "leaf", "lbd2", *_LEAF), seen.groupBy("qi").agg(F.count("*").alias("nodes"))


def fill_queues(leaves: DataFrame, n_queues: int) -> DataFrame:
    """Leaves dealt round robin, as they stand left to right: ``queue``, and ``at``, their turn to be popped there."""
    dealt = leaves.withColumn("queue", F.pmod(F.row_number().over(Window.partitionBy("qi").orderBy("leaf")) - 1, F.lit(n_queues)))
    return dealt.withColumn("at", F.row_number().over(Window.partitionBy("qi", "queue").orderBy("lbd2", "leaf")))


def limit_of(limits: np.ndarray):
    """The query's limit as a column over ``qi``."""
    return F.get(F.array(*[F.lit(float(x)) for x in slackened(limits)]), "qi")


def next_pops(queues: DataFrame, limits: np.ndarray, done: int, turns: int | None) -> DataFrame:
    """What the queues give up in their next ``turns`` turns (all that are left without): a queue stops at a head too far."""
    left = queues.where((F.col("at") > done) & (F.col("lbd2") <= limit_of(limits)))
    return left if turns is None else left.where(F.col("at") <= done + turns)


def stopping_pops(queues: DataFrame, limits: np.ndarray, done: int) -> DataFrame:
    """``qi, v``: queues that end by popping a head too far, not by being empty."""
    return queues.where((F.col("at") > done) & (F.col("lbd2") > limit_of(limits))).groupBy("qi").agg(F.countDistinct("queue").alias("v"))
