"""Exact k-nearest-neighbour search: the tree-and-queue, map and hybrid methods as one staged plan.

A block of queries is held as arrays in the tasks. Stages: seed (real distances in the leaf of least bound),
active leaves dealt to queues and active chunks at the seed, lower bounds of series, real distances of survivors in
waves of queue pops, each wave with the best distances of the one before. Points are read only where survivors
stand: their chunks, and there the runs of positions that hold them. Methods differ in which rows get a lower bound
and when:

``treequeue``      only series of the wave's leaves
``floatmap``       all series in storage order, written out before the queues start
``sorted_map``     all series in leaf order, written out before
``sorted_pruned``  series of chunks that an active root overlaps, written out before
``hybrid``         the same chunks, group after group, while the waves run: a leaf that ends below the progress mark
                   takes its bounds from there, any other computes its own

Where the seed prunes so little that active leaves hold more than ``DENSE`` pairs of queries and series, or a row would
carry more than ``ASKS`` queries, no queue, map or list of survivors is written: tasks go through the active chunks
once, in leaf order, a tile of rows at a time, and every bound by segment means that survives is followed by its
distance, each task with its own best distances so far. A block of more than ``ASKS`` queries that makes at most
``SWEEP`` pairs with the whole collection takes that pass at once, without a seed, unless counters are asked for. One
that makes more takes it after another pass, which gives the limits: distances in the tile of closest means.
"""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor
from contextlib import contextmanager
from dataclasses import dataclass, field
from functools import reduce, wraps

import numpy as np
import pyarrow as pa
from pyspark import inheritable_thread_target
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.breakpoints import encoder_edges
from ..functions.distance import SLACK, gap_table, node_bounds, node_edges, query_bounds, real_distances, word_bounds_stopping
from ..functions.summarize import matrix, paa_batch, z_batch
from ..sources.scratch import materialize
from .index import SeriesIndex
from .queues import PAIRS, descend, fill_queues, leaf_bounds, limit_of, next_pops, pairs_of_leaves, slackened, stopping_pops, stretches
from .tiles import GROUP, TILE, Held, Sides, closest

METHODS = ("treequeue", "floatmap", "sorted_map", "sorted_pruned", "hybrid")
RESULT = "query_id long, rnk int, series_id long, distance double"
_NO_ROWS = "qi int, series_id long, d2 double"
BLOCK = 4096  # queries that the tasks hold at a time
RUNS = 128  # runs of positions in one filter
PAGES = 4096  # numbers that tell the driver where survivors stand
DENSE = 1 << 21  # pairs of queries and series of active leaves above which none are written down
ASKS = 256  # queries that a row carries on average, likewise
SWEEP = 1 << 31  # pairs of a block of more than ``ASKS`` queries and all series that one pass without a seed looks at
FIRST = 4096  # rows that set a task's first limits where there are none
WIDE = 1 << 14  # queries that the tasks hold where a block makes more than ``SWEEP`` pairs
POINTS = 1 << 19  # points of these queries
ROWS = 64  # rows of a tile where limits are known


@dataclass
class Queries:
    ids: np.ndarray
    z: np.ndarray
    paa: np.ndarray

    @classmethod
    def of(cls, queries: DataFrame | Queries, n: int, w: int, normalise: bool, most: int = 4096) -> Queries:
        """One block; callers with more queries take ``blocks``."""
        if isinstance(queries, Queries):
            return queries
        rows = queries.select("query_id", "values").orderBy("query_id").limit(most + 1).collect()
        if len(rows) > most:
            raise ValueError(f"more than {most} queries in a block")
        return cls._from(rows, n, w, normalise)

    @classmethod
    def _from(cls, rows: list, n: int, w: int, normalise: bool) -> Queries:
        x = np.array([r["values"] for r in rows], np.float64).reshape(len(rows), n)
        z = z_batch(x) if normalise and len(rows) else x
        return cls(np.array([r["query_id"] for r in rows], np.int64), z, paa_batch(z, w) if len(rows) else x[:, :w])

    @classmethod
    def blocks(cls, queries: DataFrame, n: int, w: int, normalise: bool, most: int | None = None):
        """All queries in order of their ids, at most ``most`` at a time; one empty block when there are none."""
        most = most or BLOCK
        rows = queries.select("query_id", "values").orderBy("query_id")
        block = rows.limit(most + 1).collect()
        if len(block) > most:
            rows = materialize(queries.select("query_id", "values"), "queries").orderBy("query_id")
        while len(block) > most:
            after = block[most]["query_id"]  # starts the next block, with all rows of its id
            own = [r for r in block if r["query_id"] < after]
            if not own:
                raise ValueError(f"query {after} is given more than {most} times")
            yield cls._from(own, n, w, normalise)
            block = rows.where(F.col("query_id") >= after).limit(most + 1).collect()
        yield cls._from(block, n, w, normalise)

    def __len__(self) -> int:
        return len(self.ids)


@dataclass
class Best:
    """The sorted k best of each query: the bound is the k-th distance, infinite until there are k."""

    k: int
    rows: list[list[tuple[float, int]]]
    updates: int = 0

    @classmethod
    def empty(cls, queries: int, k: int) -> Best:
        return cls(k, [[] for _ in range(queries)])

    def limits(self) -> np.ndarray:
        return np.array([r[self.k - 1][0] if len(r) >= self.k else np.inf for r in self.rows])

    def merge(self, found: list) -> None:
        before = self.limits()
        for r in found:
            self.rows[r["qi"]].append((r["d2"], r["series_id"]))
        for i, r in enumerate(self.rows):
            self.rows[i] = [*{s: (d, s) for d, s in sorted(r, key=_rank)}.values()][: self.k]
        self.updates += int((self.limits() < before).sum())


def _rank(x: tuple[float, int]) -> tuple[float, int]:
    return round(x[0], 9), x[1]


@dataclass
class Run:
    result: DataFrame
    counters: dict[str, np.ndarray] = field(default_factory=dict)
    phases: dict[str, float] = field(default_factory=dict)
    trail: list[dict] = field(default_factory=list)

    def counter_rows(self, method: str, ids: np.ndarray) -> list[tuple[str, int, str, int]]:
        return [(method, int(q), c, int(v)) for c, values in self.counters.items() for q, v in zip(ids, values)]

    @contextmanager
    def phase(self, name: str):
        at = time.perf_counter()
        yield
        self.phases[name] = self.phases.get(name, 0.0) + time.perf_counter() - at


def in_blocks(f):
    """Runs ``f(index, queries, ...)`` on one block of queries after the other and puts the results together."""

    @wraps(f)
    def run(index: SeriesIndex, queries: DataFrame | Queries, *args, **options):
        if isinstance(queries, Queries):
            return f(index, queries, *args, **options)
        m = index.meta
        wide = f.__name__ == "search" and not options.get("stats") and BLOCK * m.count > SWEEP
        most = max(BLOCK, min(WIDE, POINTS // m.n)) if wide else BLOCK
        parts = [f(index, q, *args, **options) for q in Queries.blocks(queries, m.n, m.w, m.normalise, most)]
        if not isinstance(parts[0], Run):
            return reduce(DataFrame.union, parts)
        names = {c: None for p in parts for c in p.counters}  # blocks that went other ways count other things
        counters = {c: np.concatenate([p.counters.get(c, np.zeros(len(p.counters["rd"]), int)) for p in parts if p.counters]) for c in names}
        phases = {c: sum(p.phases.get(c, 0.0) for p in parts) for c in {c: None for p in parts for c in p.phases}}
        return Run(reduce(DataFrame.union, [p.result for p in parts]), counters, phases, [x for p in parts for x in p.trail])

    return run


def top_k(found: DataFrame, k: int) -> DataFrame:
    """Best ``k`` per query of ``(qi, series_id, d2)``."""
    w = Window.partitionBy("qi").orderBy(F.round("d2", 9), "series_id")
    return found.withColumn("rnk", F.row_number().over(w)).where(F.col("rnk") <= k)


def local_top(ids: np.ndarray, d2: np.ndarray, k: int) -> np.ndarray:
    """Positions of the k best of a batch, ties by id."""
    if len(d2) > 4 * k:
        some = np.flatnonzero(d2 <= np.partition(d2, k - 1)[k - 1] + 1e-9)
    else:
        some = np.arange(len(d2))
    return some[np.lexsort((ids[some], np.round(d2[some], 9)))[:k]]


def _batch(parts: list[tuple[int, np.ndarray, np.ndarray]]) -> pa.RecordBatch:
    qi = np.concatenate([np.full(len(i), q, np.int32) for q, i, _ in parts]) if parts else np.zeros(0, np.int32)
    ids = np.concatenate([i for _, i, _ in parts]) if parts else np.zeros(0, np.int64)
    d2 = np.concatenate([d for _, _, d in parts]) if parts else np.zeros(0)
    return pa.record_batch([pa.array(qi), pa.array(ids), pa.array(d2)], names=["qi", "series_id", "d2"])


def asked_stretches(batches, queries: int):
    """The batches in stretches of ``PAIRS`` pairs at most, with every query that a stretch's rows ask for and these rows.

    Without a column ``asks`` every row is for all queries.
    """
    for batch in stretches(batches, queries):
        if "asks" not in batch.schema.names:
            yield batch, ((i, np.arange(batch.num_rows)) for i in range(queries))
            continue
        asks = batch.column("asks")
        if pa.types.is_binary(asks.type):  # a bit per query
            bits = np.frombuffer(b"".join(asks.to_pylist()), np.uint8).reshape(batch.num_rows, -1)
            found, row = np.nonzero(np.unpackbits(bits, axis=1, count=queries).T)
            found, starts = np.unique(found, return_index=True)
            yield batch, zip(found.tolist(), np.split(row, starts[1:]))
            continue
        qs = asks.flatten().to_numpy()
        order = np.argsort(qs, kind="stable")
        row = np.repeat(np.arange(batch.num_rows), np.diff(asks.offsets.to_numpy()))[order]
        found, starts = np.unique(qs[order], return_index=True)
        yield batch, zip(found.tolist(), np.split(row, starts[1:]))


class Nearest:
    """A task's k best of every query yet, and the limits that they set; equal distances are within them."""

    def __init__(self, k: int, limits: np.ndarray) -> None:
        self.k, self.upto = k, slackened(limits)
        self.ids, self.d2 = np.zeros((len(limits), k), np.int64), np.full((len(limits), k), np.inf)

    def take(self, i: int, ids: np.ndarray, d2: np.ndarray) -> None:
        top = local_top(ids, d2, self.k)
        self.take_pairs(np.full(len(top), i), ids[top], d2[top])

    def take_pairs(self, i: np.ndarray, ids: np.ndarray, d2: np.ndarray) -> None:
        """Pairs of queries and rows, all at once: a query's best yet and its new pairs are ranked together."""
        ok = d2 <= self.upto[i]
        if not ok.any():
            return
        i, ids, d2 = i[ok], ids[ok], d2[ok]
        some = np.unique(i)
        i, ids, d2 = np.concatenate([np.repeat(some, self.k), i]), np.concatenate([self.ids[some].ravel(), ids]), np.concatenate([self.d2[some].ravel(), d2])
        order = np.lexsort((ids, np.round(d2, 9), i))
        rank = np.arange(len(order)) - np.searchsorted(i[order], some).repeat(np.bincount(np.searchsorted(some, i)))
        top, rank = order[rank < self.k], rank[rank < self.k]
        self.ids[i[top], rank], self.d2[i[top], rank] = ids[top], d2[top]
        self.upto[some] = np.minimum(self.upto[some], self.d2[some].max(axis=1) * (1 + SLACK) + 2 * SLACK)

    def batch(self) -> pa.RecordBatch:
        i, rank = np.nonzero(np.isfinite(self.d2))
        return pa.record_batch([pa.array(i.astype(np.int32)), pa.array(self.ids[i, rank]), pa.array(self.d2[i, rank])], names=["qi", "series_id", "d2"])


def measure(raw: DataFrame, zq: np.ndarray, k: int, limits: np.ndarray) -> DataFrame:
    """``raw(series_id, z, asks)`` -> each task's best of every asking query within its limit."""
    n = zq.shape[1]

    def kernel(batches):
        near = Nearest(k, limits)
        for batch, asking in asked_stretches(batches, len(zq)):
            z, ids = matrix(batch.column("z"), n), batch.column("series_id").to_numpy()
            for i, at in asking:
                near.take(i, ids[at], real_distances(z[at], zq[i]))
        yield near.batch()

    return raw.select("series_id", "z", "asks").mapInArrow(kernel, _NO_ROWS)


def _words_of(z: np.ndarray, m) -> np.ndarray:
    """Words of normalised points, a row per segment, as places in a query's flat gap table."""
    word = np.searchsorted(encoder_edges(m.cardinality, m.encoder), paa_batch(z, m.w), side="right")
    return np.ascontiguousarray(word.T + m.cardinality * np.arange(m.w)[:, None])


def _opened(batches, held: Held, near: Nearest, n: int):
    """Tiles of the batches; limits that are infinite come down to what the first rows of a batch say."""
    for batch in batches:
        if batch.num_rows and np.isinf(near.upto).any():
            held.tighten(matrix(batch.slice(0, FIRST).column("z"), n), near.upto, near.k)
        yield from stretches([batch], PAIRS // TILE)


def measure_dense(index: SeriesIndex, raw: DataFrame, q: Queries, k: int, limits: np.ndarray, mode: str) -> DataFrame:
    """Bounds of all of ``raw`` and distances of those that survive, in one pass: ``qi, series_id, d2`` as ``measure``, and
    a row ``qi, null, number of distances`` per task and query."""
    m, seeded = index.meta, bool(np.isfinite(limits).all())

    def by_words(z, ids, near, rd):
        """The raw cubic's bounds are no lower bounds: what they leave out is left out."""
        spots = _words_of(z, m)
        for i in range(len(q)):
            at = np.flatnonzero(gap_table(q.paa[i : i + 1], m.n, mode, m.cardinality).take(spots).sum(axis=0) <= near.upto[i])
            rd[i] += len(at)
            if len(at):
                near.take(i, ids[at], real_distances(z[at], q.z[i]))

    def kernel(batches):
        near, rd, held = Nearest(k, limits), np.zeros(len(q), np.int64), Held(q.z, q.paa, m.n, m.w)
        for batch in _opened(batches, held, near, m.n) if mode != "cubic_raw" else stretches(batches, PAIRS >> 12):
            z, ids = matrix(batch.column("z"), m.n), batch.column("series_id").to_numpy()
            if mode == "cubic_raw":
                by_words(z, ids, near, rd)
                continue
            if seeded and len(z):
                reaching = held.reaching(paa_batch(z, m.w), near.upto, ROWS)
                if reaching.mean() < 0.25:
                    for lo, some in zip(range(0, len(z), ROWS), reaching):
                        for i, j, d2 in held.near(z[lo : lo + ROWS], near.upto, rd, np.flatnonzero(some)):
                            near.take_pairs(i, ids[lo + j], d2)
                    continue
            for i, j, d2 in held.near(z, near.upto, rd):
                near.take_pairs(i, ids[j], d2)
        yield near.batch()
        yield pa.record_batch([pa.array(np.arange(len(q), dtype=np.int32)), pa.nulls(len(q), pa.int64()), pa.array(rd.astype(float))], names=["qi", "series_id", "d2"])

    return raw.select("series_id", "z").mapInArrow(kernel, _NO_ROWS)


def measure_closest(index: SeriesIndex, q: Queries, k: int) -> DataFrame:
    """Distances of each query in tiles of close means, as they stand in the leaves: ``qi, series_id, d2`` as ``measure``."""
    m = index.meta

    def kernel(batches):
        near, means, points = Nearest(k, np.full(len(q), np.inf)), Sides(q.paa), Sides(q.z)
        least = np.full(len(q), np.inf)
        for batch in batches:
            if not batch.num_rows:
                continue
            z, ids = matrix(batch.column("z"), m.n), batch.column("series_id").to_numpy()
            starts = np.arange(0, len(z), ROWS)
            middle = np.add.reduceat(paa_batch(z, m.w), starts) / np.diff(np.append(starts, len(z)))[:, None]
            at, apart = closest(means, middle)
            some = np.flatnonzero(apart < least)
            least[some] = apart[some]
            some = some[np.argsort(at[some], kind="stable")]
            tiles, cuts = np.unique(at[some], return_index=True)
            for tile, own in zip(tiles, np.split(some, cuts[1:])):
                rows = z[tile * ROWS : (tile + 1) * ROWS]
                columns, held = Sides.columns(rows), min(k, len(rows))
                for lo in range(0, len(own), GROUP):
                    asking = own[lo : lo + GROUP]
                    j = np.argpartition(-points.product(asking, columns, 0.0), held - 1, axis=1)[:, :held].ravel()
                    i = np.repeat(asking, held)
                    near.take_pairs(i, ids[tile * ROWS + j], ((rows[j] - q.z[i]) ** 2).sum(axis=1))
        yield near.batch()

    return index.raw.select("series_id", "z").mapInArrow(kernel, _NO_ROWS)


def merged_runs(spans: list[tuple[int, int]], most: int = RUNS) -> list[tuple[int, int]]:
    """Spans ``[lo, hi)`` put together where they touch, then across the smallest gaps until ``most`` are left."""
    runs: list[list[int]] = []
    for lo, hi in sorted(spans):
        if runs and lo <= runs[-1][1]:
            runs[-1][1] = max(runs[-1][1], hi)
        else:
            runs.append([lo, hi])
    if len(runs) > most:
        gaps = np.array([b[0] - a[1] for a, b in zip(runs, runs[1:])])
        cut = np.sort(np.argsort(gaps, kind="stable")[len(gaps) - most + 1 :])
        edges = [0, *(cut + 1).tolist(), len(runs)]
        runs = [[runs[a][0], runs[b - 1][1]] for a, b in zip(edges, edges[1:])]
    return [(lo, hi) for lo, hi in runs]


def places(index: SeriesIndex, spans: list[tuple[int, int]]) -> Column:
    """Filter of chunks and positions that reaches the Parquet scan: partitions, row groups, pages."""
    m = index.meta
    runs = merged_runs(spans)
    if not runs:
        return F.lit(False)
    chunk = lambda pos: min(m.n_chunks - 1, pos * m.n_chunks // max(1, m.count))
    chunks = sorted({c for lo, hi in runs for c in range(chunk(lo), chunk(hi - 1) + 1)})
    within = [(F.col("pos_leaf") >= lo) & (F.col("pos_leaf") < hi) for lo, hi in runs]
    while len(within) > 1:  # a balanced tree of alternatives
        within = [reduce(Column.__or__, within[i : i + 2]) for i in range(0, len(within), 2)]
    return F.col("chunk_id").isin(chunks) & within[0]


def read_points(index: SeriesIndex, wanted: DataFrame) -> DataFrame:
    """``wanted(pos_leaf, qi)`` or ``wanted(pos_leaf, asks)``, written before -> ``series_id, z, asks`` of those positions. The driver gets at most ``PAGES`` page numbers."""
    rows = max(64, -(-index.meta.count // PAGES))
    pages = [r[0] for r in wanted.select(F.expr(f"pos_leaf div {rows}")).distinct().collect()]
    raw = index.raw.where(places(index, [(p * rows, (p + 1) * rows) for p in pages])).select("series_id", "pos_leaf", "z")
    return raw.join(wanted if "asks" in wanted.columns else _asking(wanted, "pos_leaf"), "pos_leaf").select("series_id", "z", "asks")


def _asking(pairs: DataFrame, key: str) -> DataFrame:
    return pairs.groupBy(key).agg(F.array_sort(F.collect_set("qi")).alias("asks"))


def seed(index: SeriesIndex, q: Queries, k: int, mode: str = "table", probe: int = 1) -> tuple[Best, dict[str, np.ndarray]]:
    """Real distances in the leaves of least bound, as many as hold ``max(k, probe leaves)`` series."""
    need = max(k, 1)
    near = leaf_bounds(index, q, np.full(len(q), np.inf), mode, least=max(need, probe))
    w = Window.partitionBy("qi").orderBy("lbd2", "leaf")
    near = near.withColumn("held", F.sum("series").over(w) - F.col("series")).withColumn("at", F.row_number().over(w)).where((F.col("held") < need) | (F.col("at") <= probe))
    rows = near.select("qi", "leaf", "series", "pos_lo", "pos_hi").collect()  # a few leaves per query
    best = Best.empty(len(q), k)
    counters = {"rd_seed": np.zeros(len(q), int)}
    if not rows:
        return best, counters
    by_leaf = index.spark.createDataFrame([(r["leaf"], r["qi"]) for r in rows], "leaf string, qi int")
    raw = index.raw.where(places(index, [(r["pos_lo"], r["pos_hi"]) for r in rows])).join(F.broadcast(_asking(by_leaf, "leaf")), "leaf")
    best.merge(top_k(measure(raw, q.z, k, np.full(len(q), np.inf)), k).collect())
    for r in rows:
        counters["rd_seed"][r["qi"]] += r["series"]
    return best, counters


def active_roots(index: SeriesIndex, q: Queries, limits: np.ndarray, mode: str = "table") -> DataFrame:
    """``qi, root_word, series, chunk_lo, chunk_hi`` of roots within the limits."""
    m = index.meta

    def kernel(batches):
        for batch in stretches(batches, len(q)):
            root = batch.column("root_word").to_numpy()
            prefix = np.stack([(root >> (m.w - 1 - s)) & 1 for s in range(m.w)], axis=1)
            bound = node_bounds(q.paa, *node_edges(prefix, np.ones_like(prefix), mode, m.cardinality), m.n)
            i, j = np.nonzero(bound <= slackened(limits)[:, None])
            yield pa.record_batch([pa.array(i.astype(np.int32)), *(batch.column(c).take(pa.array(j)) for c in ("root_word", "series", "chunk_lo", "chunk_hi"))], names=["qi", "root_word", "series", "chunk_lo", "chunk_hi"])

    return index.roots.mapInArrow(kernel, "qi int, root_word long, series long, chunk_lo int, chunk_hi int")


def active_chunks(index: SeriesIndex, q: Queries, limits: np.ndarray, mode: str = "table") -> DataFrame:
    """``qi, chunk_id`` that an active root overlaps."""
    return active_roots(index, q, limits, mode).select("qi", F.explode(F.sequence("chunk_lo", "chunk_hi")).alias("chunk_id")).distinct()


def chunks_asked(index: SeriesIndex, q: Queries, limits: np.ndarray, mode: str = "table") -> np.ndarray:
    """``(chunks, queries)``: whether an active root of the query overlaps the chunk; a task sends a bit for each."""
    m = index.meta

    def kernel(batches):
        asked = np.zeros((m.n_chunks, len(q)), bool)
        for batch in stretches(batches, len(q) << 3):
            root = batch.column("root_word").to_numpy()
            prefix = np.stack([(root >> (m.w - 1 - s)) & 1 for s in range(m.w)], axis=1)
            active = node_bounds(q.paa, *node_edges(prefix, np.ones_like(prefix), mode, m.cardinality), m.n) <= slackened(limits)[:, None]
            for j, (lo, hi) in enumerate(zip(batch.column("chunk_lo").to_pylist(), batch.column("chunk_hi").to_pylist())):
                asked[lo : hi + 1] |= active[:, j]
        some = np.flatnonzero(asked.any(axis=1))
        yield pa.record_batch([pa.array(some.astype(np.int32)), pa.array([b.tobytes() for b in np.packbits(asked[some], axis=1)], pa.binary())], names=["chunk_id", "bits"])

    asked = np.zeros((m.n_chunks, len(q)), bool)
    for r in index.roots.mapInArrow(kernel, "chunk_id int, bits binary").collect():
        asked[r["chunk_id"]] |= np.unpackbits(np.frombuffer(r["bits"], np.uint8), count=len(q)).astype(bool)
    return asked


_TYPES = {"series_id": "long", "leaf": "string", "pos_storage": "long", "pos_leaf": "long"}


def _bounds_map(rows: DataFrame, q: Queries, m, limits: np.ndarray, mode: str, key: list[str], survivors: bool, early: bool = False) -> DataFrame:
    """Lower bounds of ``rows(word, *key)`` for the queries in ``asks``, or for all without such a column: an array
    over all queries (32 bits, rounded down, NaN where not asked), or one row per survivor.

    ``early``: a bound stops adding segments when it passes its limit; that decides survivors, so only those come back.
    """
    asked = "asks" in rows.columns
    table = lambda k: gap_table(q.paa[k : k + 1], m.n, mode, m.cardinality)[0]

    upto = slackened(limits)

    def kernel(batches):
        for batch, asking in asked_stretches(batches, len(q)):
            words = np.frombuffer(b"".join(batch.column("word").to_pylist()), np.uint8).reshape(-1, m.w)
            keep = [batch.column(c) for c in key]
            if survivors:
                i, at, bound = [np.zeros(0, np.int32)], [np.zeros(0, np.int32)], [np.zeros(0)]
                for k, rows_ in asking:
                    if early:
                        b, stopped, _ = word_bounds_stopping(table(k), words[rows_], upto[k])
                        ok = ~stopped
                    else:
                        b = query_bounds(q.paa[k], words[rows_], m.n, mode, m.cardinality)
                        ok = b <= upto[k]
                    i.append(np.full(ok.sum(), k, np.int32))
                    at.append(rows_[ok].astype(np.int32))
                    bound.append(b[ok])
                i, at, bound = (np.concatenate(x) for x in (i, at, bound))
                for lo in range(0, len(i), 1 << 17):
                    some = slice(lo, lo + (1 << 17))
                    yield pa.record_batch([pa.array(i[some]), pa.array(bound[some]), *(c.take(pa.array(at[some])) for c in keep)], names=["qi", "lbd2", *key])
            else:
                out = np.full((len(words), len(q)), np.nan, np.float32)
                for k, rows_ in asking:
                    b = query_bounds(q.paa[k], words[rows_], m.n, mode, m.cardinality)
                    short = b.astype(np.float32)
                    out[rows_, k] = np.where(short > b, np.nextafter(short, np.float32(-np.inf)), short)
                offsets = pa.array(np.arange(len(out) + 1, dtype=np.int32) * len(q))
                yield pa.record_batch([pa.ListArray.from_arrays(offsets, pa.array(out.ravel())), *keep], names=["lbds", *key])

    tail = ", ".join(f"{c} {_TYPES[c]}" for c in key)
    return rows.select("word", *(["asks"] if asked else []), *key).mapInArrow(kernel, f"qi int, lbd2 double, {tail}" if survivors else f"lbds array<float>, {tail}")


def _lookup(bounds: DataFrame, asking: DataFrame, limits: np.ndarray) -> DataFrame:
    """Survivors of the wave's leaves by the written map."""
    rows = bounds.join(asking, "leaf").select("pos_leaf", F.explode("asks").alias("qi"), "lbds")
    return rows.where(F.get("lbds", "qi") <= limit_of(limits)).select("qi", "pos_leaf")


def _own_bounds(index: SeriesIndex, wave: DataFrame, q: Queries, limits: np.ndarray, mode: str, early: bool) -> DataFrame:
    """Survivors of the wave's leaves by bounds computed now, from the chunks that hold these leaves."""
    chunks = [r[0] for r in wave.select(F.explode(F.sequence("chunk_lo", "chunk_hi"))).distinct().collect()]  # at most n_chunks
    rows = index.summary.where(F.col("chunk_id").isin(chunks)).join(_asking(wave, "leaf"), "leaf")
    return _bounds_map(rows, q, index.meta, limits, mode, ["leaf", "pos_leaf"], True, early).select("qi", "pos_leaf")


class ChunkBounds:
    """Survivors of the active chunks, one job per group of chunks in the order of their positions."""

    def __init__(self, index: SeriesIndex, q: Queries, asking: DataFrame, chunks: list[int], limits: np.ndarray, mode: str, requests: int, early: bool) -> None:
        self.index, self.q, self.asking, self.limits, self.mode, self.early = index, q, asking, limits, mode, early
        self.groups = [g.tolist() for g in np.array_split(np.array(sorted(chunks), int), max(1, min(requests, len(chunks)))) if len(g)]
        self.parts: list[DataFrame] = []
        self.ready = (0 if self.groups else index.meta.count, 0)  # position below which all bounds are there, and parts that hold them

    def step(self) -> bool:
        """One more group; False when there is none left."""
        done, m = len(self.parts), self.index.meta
        if done == len(self.groups):
            return False
        rows = self.index.summary.where(F.col("chunk_id").isin(self.groups[done])).join(F.broadcast(self.asking), "chunk_id")  # at most n_chunks rows
        self.parts.append(materialize(_bounds_map(rows, self.q, m, self.limits, self.mode, ["leaf", "pos_leaf"], True, self.early), "chunk-survivors"))
        upto = -(-self.groups[done + 1][0] * m.count // m.n_chunks) if done + 1 < len(self.groups) else m.count
        self.ready = (upto, done + 1)
        return True

    def all(self) -> None:
        while self.step():
            pass

    def survivors(self, parts: int, wave: DataFrame, limits: np.ndarray) -> DataFrame | None:
        if not parts:
            return None
        rows = reduce(DataFrame.unionByName, self.parts[:parts])
        return rows.where(F.col("lbd2") <= limit_of(limits)).join(wave.select("qi", "leaf"), ["qi", "leaf"], "left_semi").select("qi", "pos_leaf")


@in_blocks
def search(index: SeriesIndex, queries: DataFrame, k: int = 1, method: str = "hybrid", n_queues: int = 20, mode: str = "table", growth: int | None = None, single_pass: bool = False, probe: int = 1, overlap: bool = True, stats: bool = False, requests: int = 4, descent: bool = False, early: bool = False) -> Run:
    """Exact (for admissible ``mode``) k nearest neighbours, cost counters per query and seconds per phase.

    Each of ``n_queues`` queues gives up its head in the first wave; later waves are ``growth`` times longer, or all
    that is left. ``requests``: jobs that the bounds of ``hybrid`` are asked in; with ``overlap`` they run beside the waves,
    without it one before each wave, so that progress is the same in every run. ``descent``: leaves are found from
    the roots down. Ties go to the smaller id. Counters cost jobs of their own and are filled only with ``stats``.
    """
    if method not in METHODS:
        raise ValueError(f"unknown method {method}")
    m = index.meta
    q = Queries.of(queries, m.n, m.w, m.normalise)
    spark = index.spark
    run = Run(spark.createDataFrame([], RESULT))
    if not len(q) or not m.count:
        return run
    zero = lambda: np.zeros(len(q), int)
    if not stats and mode != "cubic_raw" and len(q) > ASKS:
        best = Best.empty(len(q), k)
        if len(q) * m.count > SWEEP:
            with run.phase("seed"):
                best.merge(top_k(measure_closest(index, q, k), k).collect())
        with run.phase("drain"):
            found = measure_dense(index, index.raw, q, k, best.limits(), mode)
            best.merge(top_k(found.where("series_id IS NOT NULL"), k).collect())
        run.trail.append({"wave": 1, "progress": m.count, "parts": 0})
        return _ended(run, spark, q, best, {c: zero() for c in ("rd", "survivors")}, 1)
    with run.phase("seed"):
        best, counters = seed(index, q, k, mode, probe)
    limits = best.limits()
    counters |= {c: zero() for c in ("leaves_inserted", "leaves_popped", "lbd", "survivors")} | {"rd": counters["rd_seed"].copy()}

    def count(df: DataFrame, name: str, value: str = "count(*)") -> None:
        if not stats:
            return
        for r in df.groupBy("qi").agg(F.expr(value).alias("v")).collect():
            counters.setdefault(name, zero())[r["qi"]] += r["v"] or 0

    with run.phase("fill"):
        near = leaf_bounds(index, q, limits, mode)
        dense = pairs_of_leaves(index, q, limits, mode) > DENSE
        asked = chunks_asked(index, q, limits, mode) if dense or len(q) > ASKS else None
        if asked is not None and method != "treequeue":
            dense = dense or method in ("floatmap", "sorted_map") or asked.sum() > ASKS * max(1, asked.any(axis=1).sum())
    if dense:
        with run.phase("prepare"):
            chunks = np.flatnonzero(asked.any(axis=1)).tolist()
            held = index.raw.where(F.col("chunk_id").isin(chunks))
            if stats:
                counters["lbd"] += held.count()
            count(near, "leaves_inserted")
            count(near, "leaves_popped")
        with run.phase("drain"):
            found = materialize(measure_dense(index, held, q, k, limits, mode), "nearest")
            best.merge(top_k(found.where("series_id IS NOT NULL"), k).collect())
            for r in found.where("series_id IS NULL").groupBy("qi").agg(F.sum("d2").alias("v")).collect():
                counters["survivors"][r["qi"]] += int(r["v"])
        run.trail.append({"wave": 1, "progress": m.count, "parts": 0})
        return _ended(run, spark, q, best, counters, 1)
    summary, bounds, producer, future = index.summary, None, None, None
    pool = ThreadPoolExecutor(1)
    with run.phase("prepare"):
        if method in ("sorted_pruned", "hybrid"):
            chunks = active_chunks(index, q, limits, mode)
            asking = materialize(_asking(chunks, "chunk_id"), "active-chunks")
            wanted = [r["chunk_id"] for r in asking.select("chunk_id").collect()]  # at most n_chunks numbers
            held = summary.groupBy("chunk_id").count().withColumnRenamed("count", "series")
            count(chunks.join(held, "chunk_id"), "lbd", "sum(series)")
            count(chunks, "active_chunks")
            if method == "hybrid":
                producer = ChunkBounds(index, q, asking, wanted, limits, mode, requests, early)
                future = pool.submit(inheritable_thread_target(spark)(producer.all)) if overlap and not single_pass else None
        elif method in ("floatmap", "sorted_map"):
            counters["lbd"] += m.count
    with run.phase("fill"):
        if descent:
            found, nodes = descend(index, q, limits, mode)
            count(nodes, "node_bounds", "sum(nodes)")
        else:
            found = leaf_bounds(index, q, limits, mode)
        leaves = materialize(fill_queues(found, n_queues), "queues")
        count(leaves, "leaves_inserted")
    with run.phase("bounds"):
        if method == "floatmap":
            # the map knows storage positions only; leaves find theirs through a shuffle
            full_map = materialize(_bounds_map(summary, q, m, limits, mode, ["pos_storage"], False), "map")
            bounds = summary.select("leaf", "pos_storage", "pos_leaf").join(full_map, "pos_storage")
        elif method == "sorted_map":
            bounds = materialize(_bounds_map(summary, q, m, limits, mode, ["leaf", "pos_leaf"], False), "map")
        elif method == "sorted_pruned":
            rows = summary.where(F.col("chunk_id").isin(wanted)).join(F.broadcast(asking), "chunk_id")
            bounds = materialize(_bounds_map(rows, q, m, limits, mode, ["leaf", "pos_leaf"], False), "map")
        elif method == "hybrid" and single_pass:
            producer.all()
    done, turns, waves = 0, 1, 0
    while True:
        with run.phase("drain"):
            limits = best.limits()
            last = single_pass or waves > 0 and growth is None
            wave = next_pops(leaves, limits, done, None if last else turns)
            if method == "treequeue":
                survivors = _own_bounds(index, wave, q, limits, mode, early)
                count(wave, "lbd", "sum(series)")
            elif method == "hybrid":
                if future is None:
                    producer.step()
                progress, parts = producer.ready
                late = wave.where(F.col("pos_hi") > progress)
                survivors = producer.survivors(parts, wave.where(F.col("pos_hi") <= progress), limits)
                if progress < m.count:
                    own = _own_bounds(index, late, q, limits, mode, early)
                    survivors = own if survivors is None else survivors.unionByName(own)
                    count(late, "lbd_inline", "sum(series)")
                count(wave.where(F.col("pos_hi") <= progress), "leaves_by_map")
                count(late, "leaves_by_own")
                run.trail.append({"wave": waves + 1, "progress": progress, "parts": parts})
            else:
                survivors = _lookup(bounds, _asking(wave, "leaf"), limits)
            survivors = materialize(survivors, "survivors")
            count(wave, "leaves_popped")
            count(survivors, "survivors")
            best.merge(top_k(measure(read_points(index, survivors), q.z, k, limits), k).collect())
        waves += 1
        if not last:
            done += turns
            turns *= growth or 1
        if last or growth and next_pops(leaves, best.limits(), done, None).isEmpty():
            break
    if future:
        future.result()  # nothing of it is needed any more, but its errors are
    pool.shutdown()
    count(stopping_pops(leaves, limits if last else best.limits(), done), "leaves_popped", "sum(v)")
    return _ended(run, spark, q, best, counters, waves)


def _ended(run: Run, spark, q: Queries, best: Best, counters: dict[str, np.ndarray], waves: int) -> Run:
    counters["rd"] += counters["survivors"]
    counters["bsf_updates"] = np.full(len(q), best.updates)
    counters["waves"] = np.full(len(q), waves)
    run.counters, run.result = counters, _rows(spark, q, best)
    return run


def _rows(spark, q: Queries, best: Best) -> DataFrame:
    return spark.createDataFrame([(int(q.ids[i]), r + 1, int(s), float(np.sqrt(d))) for i, found in enumerate(best.rows) for r, (d, s) in enumerate(found)], RESULT)


def knn(index: SeriesIndex, queries: DataFrame, k: int = 1, method: str = "hybrid", **options) -> DataFrame:
    return search(index, queries, k, method, **options).result


def search_stats(index: SeriesIndex, queries: DataFrame, k: int = 1, method: str = "hybrid", **options) -> DataFrame:
    """``method, query_id, counter, value``."""
    ids = np.array([r["query_id"] for r in queries.select("query_id").orderBy("query_id").collect()])
    run = search(index, queries, k, method, stats=True, **options)
    return index.spark.createDataFrame(run.counter_rows(method, ids), "method string, query_id long, counter string, value long")


def run_session(index: SeriesIndex, queries: DataFrame, k: int = 1, method: str = "hybrid", **options) -> tuple[DataFrame, list[float]]:
    """Queries one after the other, and the seconds that each took."""
    m = index.meta
    parts, took = [], []
    for q in Queries.blocks(queries, m.n, m.w, m.normalise):
        for i in range(len(q)):
            at = time.perf_counter()
            parts.append(search(index, Queries(q.ids[i : i + 1], q.z[i : i + 1], q.paa[i : i + 1]), k, method, **options).result)
            took.append(time.perf_counter() - at)
    return (reduce(DataFrame.union, parts) if parts else index.spark.createDataFrame([], RESULT)), took


@in_blocks
def approximate_search(index: SeriesIndex, queries: DataFrame, k: int = 1, probe: int = 1, mode: str = "table") -> DataFrame:
    """The seed alone: an upper bound of the true distances."""
    m = index.meta
    q = Queries.of(queries, m.n, m.w, m.normalise)
    best, _ = seed(index, q, k, mode, probe)
    return _rows(index.spark, q, best)


def _bits(index: SeriesIndex, q: Queries, limits: np.ndarray, mode: str, lo: int, hi: int) -> DataFrame:
    """``qi, bucket, bits``: one bit per storage position of ``[lo, hi)`` says whether its bound survives."""
    rows = index.summary.where((F.col("pos_storage") >= lo) & (F.col("pos_storage") < hi))
    at = F.col("pos_storage") + 1
    kept = _bounds_map(rows, q, index.meta, limits, mode, ["pos_storage"], True)
    return kept.groupBy("qi", F.bitmap_bucket_number(at).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(at)).alias("bits"))


def _row_bits(index: SeriesIndex, q: Queries, limits: np.ndarray, mode: str, lo: int, hi: int) -> DataFrame:
    """``pos_leaf, asks`` of the series at storage positions ``[lo, hi)``: one bit per query says whether the bound survives; rows without any are left out."""
    m = index.meta
    upto = slackened(limits)

    def kernel(batches):
        for batch in stretches(batches, len(q)):
            words = np.frombuffer(b"".join(batch.column("word").to_pylist()), np.uint8).reshape(-1, m.w)
            ok = np.stack([query_bounds(p, words, m.n, mode, m.cardinality) <= x for p, x in zip(q.paa, upto)], axis=1)
            some = np.flatnonzero(ok.any(axis=1))
            yield pa.record_batch([batch.column("pos_leaf").take(pa.array(some)), pa.array([b.tobytes() for b in np.packbits(ok[some], axis=1)], pa.binary())], names=["pos_leaf", "asks"])

    rows = index.summary.where((F.col("pos_storage") >= lo) & (F.col("pos_storage") < hi))
    return rows.select("word", "pos_leaf").mapInArrow(kernel, "pos_leaf long, asks binary")


def _bit_counts(bits: DataFrame, queries: int) -> DataFrame:
    """``qi, v``: set bits of each query."""

    def kernel(batches):
        total = np.zeros(queries, np.int64)
        for batch in stretches(batches, queries):
            raw = np.frombuffer(b"".join(batch.column("asks").to_pylist()), np.uint8).reshape(batch.num_rows, -1)
            total += np.unpackbits(raw, axis=1, count=queries).sum(axis=0, dtype=np.int64)
        yield pa.record_batch([pa.array(np.arange(queries, dtype=np.int32)), pa.array(total)], names=["qi", "v"])

    return bits.select("asks").mapInArrow(kernel, "qi int, v long").groupBy("qi").agg(F.sum("v").alias("v"))


@in_blocks
def bitmap_scan(index: SeriesIndex, queries: DataFrame, k: int = 1, mode: str = "table", parts: int = 1) -> Run:
    """One bit per series and query says whether its bound survives; only set positions are read, the others skipped.

    ``parts``: the collection is gone through in so many stretches of storage order, each with the best distances of
    the one before.
    """
    m = index.meta
    q = Queries.of(queries, m.n, m.w, m.normalise)
    run = Run(index.spark.createDataFrame([], RESULT))
    if not len(q) or not m.count:
        return run
    best, counters = seed(index, q, k, mode)
    counters |= {"lbd": np.full(len(q), m.count), "survivors": np.zeros(len(q), int)}
    for p in range(parts):
        limits = best.limits()
        bits = materialize(_row_bits(index, q, limits, mode, p * m.count // parts, (p + 1) * m.count // parts), "survivor-bits")
        for r in _bit_counts(bits, len(q)).collect():
            counters["survivors"][r["qi"]] += r["v"]
        best.merge(top_k(measure(read_points(index, bits), q.z, k, limits), k).collect())
    counters["rd"] = counters["rd_seed"] + counters["survivors"]
    run.counters, run.result = counters, _rows(index.spark, q, best)
    return run


@in_blocks
def survivor_bitmaps(index: SeriesIndex, queries: DataFrame, k: int = 1, mode: str = "table") -> DataFrame:
    """The survivor bits at the seed: ``query_id, bucket, bits, survivors`` per bucket of storage positions."""
    m = index.meta
    q = Queries.of(queries, m.n, m.w, m.normalise)
    best, _ = seed(index, q, k, mode)
    ids = F.array(*[F.lit(int(i)).cast("long") for i in q.ids])
    return _bits(index, q, best.limits(), mode, 0, m.count).select(F.get(ids, "qi").alias("query_id"), "bucket", "bits", F.bitmap_count("bits").alias("survivors"))
