"""The tree index as tables: words split to leaves, series laid out in leaf order, roots and chunks as intervals.

``raw(series_id, z, leaf, pos_leaf, chunk_id)`` and ``summary(series_id, word, root_word, leaf, pos_leaf,
pos_storage, chunk_id)`` share one clustering; ``nodes``, ``leaves`` and ``roots`` are small beside them.
A leaf's key is its root word in hex and the bits taken at each split, so keys sort as leaves stand left to right.
"""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.summarize import summaries
from ..sources.collections import clean
from ..sources.scratch import materialize

ROW_GROUP = 4 << 20  # bytes
_SPLIT = "kind string, root_word long, node string, prefix binary, bits binary, split_segment int, series long, word binary"


@dataclass
class Meta:
    n: int
    w: int
    cardinality: int
    encoder: str
    leaf_capacity: int
    n_chunks: int
    normalise: bool
    count: int
    version: int = 1


@dataclass
class SeriesIndex:
    meta: Meta
    raw: DataFrame
    summary: DataFrame
    nodes: DataFrame
    leaves: DataFrame
    roots: DataFrame

    @property
    def spark(self) -> SparkSession:
        return self.raw.sparkSession


def choose_split(words: np.ndarray, counts: np.ndarray, bits: np.ndarray, full: int) -> int | None:
    """Segment whose next bit divides the series most evenly; the lowest of equals; None if no bits are left."""
    total, best = counts.sum(), None
    for s in np.flatnonzero(bits < full).tolist():
        ones = counts[(words[:, s] >> (full - bits[s] - 1)) & 1 == 1].sum()
        uneven = abs(2 * int(ones) - int(total))
        if best is None or uneven < best[0]:
            best = (uneven, s)
    return None if best is None else best[1]


def split_words(words: np.ndarray, counts: np.ndarray, bits: np.ndarray, node: str, capacity: int, full: int):
    """Yields ``(kind, node, prefix, bits, split segment, series, rows of words)``, depth first, left to right."""
    todo = [(np.arange(len(words)), bits, node)]
    while todo:
        rows, b, key = todo.pop()
        total = int(counts[rows].sum())
        first = words[rows[0]].astype(int)
        prefix = (first >> (full - b)).astype(np.uint8)
        s = choose_split(words[rows], counts[rows], b, full) if total > capacity and len(rows) > 1 else None
        if s is None:
            yield "leaf", key, prefix, b, -1, total, rows
            continue
        yield "inner", key, prefix, b, s, total, rows[:0]
        bit = (words[rows, s] >> (full - b[s] - 1)) & 1
        deeper = b.copy()
        deeper[s] += 1
        for v in (1, 0):
            side = rows[bit == v]
            if len(side):
                todo.append((side, deeper, f"{key}{v}"))


def _split_kernel(w: int, capacity: int, full: int):
    def kernel(key, t):
        words = np.frombuffer(b"".join(t.column("word").to_pylist()), np.uint8).reshape(-1, w)
        order = np.lexsort(words.T[::-1])
        words, counts = words[order], t.column("count").to_numpy()[order]
        root, node = key[0].as_py(), key[1].as_py()
        bits = np.frombuffer(t.column("bits")[0].as_py(), np.uint8).astype(int)
        out = []
        for kind, name, prefix, b, s, total, rows in split_words(words, counts, bits, node, capacity, full):
            meta = (prefix.tobytes(), b.astype(np.uint8).tobytes(), s, total)
            out.append((kind, root, name, *meta, None))
            if kind == "leaf":
                out += [("word", root, name, None, None, None, int(counts[r]), words[r].tobytes()) for r in rows]
        types = (pa.string(), pa.int64(), pa.string(), pa.binary(), pa.binary(), pa.int32(), pa.int64(), pa.binary())
        names = [x.split()[0] for x in _SPLIT.split(", ")]
        return pa.table([pa.array([r[i] for r in out], t) for i, t in enumerate(types)], names=names)

    return kernel


def _split_crowded(words: DataFrame, w: int, capacity: int, full: int, local_words: int) -> tuple[DataFrame, list[DataFrame]]:
    """Level by level, as aggregations over distinct words, until no node holds more than ``local_words`` of them."""
    inner = []
    byte = lambda c, s: F.conv(F.hex(F.substring(c, s + 1, 1)), 16, 10).cast("int")
    for level in range(w * full):
        bit = lambda s: F.when(byte("bits", s) < full, F.getbit(byte("word", s), F.greatest(F.lit(0), F.lit(full - 1) - byte("bits", s))).cast("int"))
        crowd = words.groupBy("root_word", "node").agg(F.count("*").alias("distinct"), F.sum("count").alias("series"), F.first("bits").alias("bits"), F.first("word").alias("word"), *[F.sum(F.col("count") * bit(s)).alias(f"ones{s}") for s in range(w)])
        crowd = materialize(crowd.where((F.col("distinct") > local_words) & (F.col("series") > capacity)), "crowded-nodes")
        if crowd.isEmpty():
            return words, inner
        best = F.array_min(F.array(*[F.when(byte("bits", s) < full, F.struct(F.abs(2 * F.col(f"ones{s}") - F.col("series")).alias("uneven"), F.lit(s).alias("s"))) for s in range(w)]))
        chosen = crowd.select("root_word", "node", "bits", "series", F.col("word").alias("one"), best["s"].alias("s"))
        prefix = F.unhex(F.concat(*[F.lpad(F.hex(F.call_function("shiftright", byte("one", s), F.lit(full) - byte("bits", s)).cast("long")), 2, "0") for s in range(w)]))
        inner.append(chosen.select(F.lit("inner").alias("kind"), "root_word", "node", prefix.alias("prefix"), "bits", F.col("s").alias("split_segment"), "series", F.lit(None).cast("binary").alias("word")))
        deeper = F.unhex(F.concat(*[F.lpad(F.hex((byte("bits", s) + F.when(F.col("s") == s, 1).otherwise(0)).cast("long")), 2, "0") for s in range(w)]))
        taken = F.coalesce(*[F.when(F.col("s") == s, bit(s)) for s in range(w)])
        moved = words.join(chosen.select("root_word", "node", "s"), ["root_word", "node"], "left")
        words = materialize(
            moved.select(
                "root_word",
                F.when(F.col("s").isNull(), F.col("node")).otherwise(F.concat("node", taken.cast("string"))).alias("node"),
                F.when(F.col("s").isNull(), F.col("bits")).otherwise(deeper).alias("bits"),
                "word",
                "count",
            ),
            f"words-{level}",
        )
    return words, inner


def numbered(df: DataFrame, order: list[str], name: str) -> DataFrame:
    """Global row numbers in the given order: one range shuffle, then each partition's rows before it."""
    base = df.repartitionByRange(*order).sortWithinPartitions(*order)
    base = materialize(base.withColumn("_id", F.monotonically_increasing_id()), name)
    part = F.shiftright("_id", 33)
    sizes = base.groupBy(part.alias("part")).count().collect()  # a row per partition
    at, offsets = 0, []
    for r in sorted(sizes, key=lambda r: r["part"]):
        offsets.append((r["part"], at))
        at += r["count"]
    starts = df.sparkSession.createDataFrame(offsets or [(0, 0)], "_part long, _start long")
    return base.withColumn("_part", part).join(F.broadcast(starts), "_part").withColumn(name, F.col("_start") + F.col("_id").bitwiseAND((1 << 33) - 1)).drop("_id", "_part", "_start")


def build_index(series: DataFrame, n: int, w: int = 16, cardinality: int = 256, leaf_capacity: int = 100, n_chunks: int = 32, encoder: str = "table", normalise: bool = True, local_words: int = 200_000, on_bad: str = "fail") -> SeriesIndex:
    """``series(series_id, values)`` of length ``n`` -> index. Leaves over capacity hold one word only.

    Series that are null, of another length or not finite make the build fail, or are left out (``on_bad="drop"``).
    """
    if on_bad == "drop":
        series = clean(series, n)
    full = cardinality.bit_length() - 1
    s = materialize(summaries(series, n, w, cardinality, encoder, normalise), "summaries")
    count = s.count()
    one = bytes([1] * w)
    words = s.groupBy("root_word", "word").count().select("root_word", F.concat(F.lpad(F.hex("root_word"), 16, "0"), F.lit("/")).alias("node"), F.lit(bytearray(one)).alias("bits"), "word", "count")
    words, inner = _split_crowded(words, w, leaf_capacity, full, local_words)
    split = words.groupBy("root_word", "node").applyInArrow(_split_kernel(w, leaf_capacity, full), _SPLIT)
    for x in inner:
        split = split.unionByName(x)
    split = materialize(split, "nodes")
    placed = s.join(split.where("kind = 'word'").select("word", F.col("node").alias("leaf")), "word")
    laid = numbered(placed, ["leaf", "series_id"], "pos_leaf")
    storage = numbered(s.select("series_id"), ["series_id"], "pos_storage")
    chunk = F.least(F.lit(n_chunks - 1), F.floor(F.col("pos_leaf") * n_chunks / max(1, count))).cast("int")
    laid = laid.withColumn("chunk_id", chunk)
    # positions ascend in each file, in small row groups: a scan by runs of positions reads only where they are
    raw = materialize(laid.select("series_id", "z", "leaf", "pos_leaf", "chunk_id").sortWithinPartitions("chunk_id", "pos_leaf"), "raw", "chunk_id", {"parquet.block.size": ROW_GROUP})
    summary = materialize(laid.select("series_id", "word", "root_word", "leaf", "pos_leaf", "chunk_id").join(storage, "series_id").select("series_id", "word", "root_word", "leaf", "pos_leaf", "pos_storage", "chunk_id").repartitionByRange("pos_leaf").sortWithinPartitions("pos_leaf"), "summary", "chunk_id")
    spans = summary.groupBy("leaf").agg(F.min("pos_leaf").alias("pos_lo"), (F.max("pos_leaf") + 1).alias("pos_hi"), F.min("chunk_id").alias("chunk_lo"), F.max("chunk_id").alias("chunk_hi"))
    nodes = split.where("kind <> 'word'").drop("word")
    leaves = materialize(nodes.where("kind = 'leaf'").withColumnRenamed("node", "leaf").join(spans, "leaf").select("leaf", "root_word", "prefix", "bits", "series", "pos_lo", "pos_hi", "chunk_lo", "chunk_hi"), "leaves")
    roots = materialize(leaves.groupBy("root_word").agg(F.sum("series").alias("series"), F.min("pos_lo").alias("pos_lo"), F.max("pos_hi").alias("pos_hi"), F.min("chunk_lo").alias("chunk_lo"), F.max("chunk_hi").alias("chunk_hi"), F.count("*").alias("leaves")), "roots")
    return SeriesIndex(Meta(n, w, cardinality, encoder, leaf_capacity, n_chunks, normalise, count), raw, summary, nodes, leaves, roots)


_TABLES = ("raw", "summary", "nodes", "leaves", "roots")


def save_index(index: SeriesIndex, path: str) -> None:
    for name in _TABLES:
        writer = getattr(index, name).write
        (writer.partitionBy("chunk_id") if name in ("raw", "summary") else writer).parquet(f"{path}/{name}")
    index.spark.createDataFrame([(json.dumps(asdict(index.meta)),)], "meta string").coalesce(1).write.text(f"{path}/meta")


def load_index(spark: SparkSession, path: str) -> SeriesIndex:
    meta = Meta(**json.loads(spark.read.text(f"{path}/meta").first()[0]))
    return SeriesIndex(meta, *(spark.read.parquet(f"{path}/{name}") for name in _TABLES))


def append_index(index: SeriesIndex, series: DataFrame) -> SeriesIndex:
    """The index with more series, built anew over the normalised points of the old ones and the new ones."""
    m = index.meta
    old = index.raw.select("series_id", F.col("z").alias("values"))
    new = summaries(series, m.n, m.w, m.cardinality, m.encoder, m.normalise).select("series_id", F.col("z").alias("values"))
    out = build_index(old.union(new), m.n, m.w, m.cardinality, m.leaf_capacity, m.n_chunks, m.encoder, normalise=False)
    out.meta.normalise = m.normalise
    return out


def storage_report(index: SeriesIndex) -> DataFrame:
    """Bytes of points and of words per series, and their ratio, at four bytes a point."""
    m = index.meta
    return index.summary.agg(F.count("*").alias("series"), (F.count("*") * m.n * 4).alias("raw_bytes"), F.sum(F.octet_length("word")).alias("word_bytes")).withColumn("ratio", F.col("raw_bytes") / F.col("word_bytes"))
