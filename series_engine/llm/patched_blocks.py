"""Token ids in patched frame-of-reference files.

A stream of ids is cut in blocks. Each block stores its minimum and the differences to it, packed at the
width that holds a chosen share of them; larger differences go to the block's exception list. A table of
block starts lets a reader decode any range of ids alone.

File: magic ``TPF1``, then little-endian counts (documents, ids, blocks, bytes of payload), the documents'
ids and lengths, the block table (start in payload, minimum, width, exceptions), the payload. A block's
payload is its packed low bits, then positions and high bits of its exceptions.
"""

from __future__ import annotations

import struct
import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialize, scratch_path
from .tokens import encoder

BLOCK = 128
MAGIC = b"TPF1"
NO_ID = -(2**63)  # stands for a null doc_id in files
_HEAD = struct.Struct("<4sQQQQ")
_TABLE = np.dtype([("start", "<u8"), ("low", "<u4"), ("width", "u1"), ("patches", "<u2")])


def _pack(x: np.ndarray, w: int) -> np.ndarray:
    """Low ``w`` bits of ``x[value, block]`` -> packed bytes per block; one step packs a value of all blocks."""
    mask = np.uint64((1 << w) - 1)
    out = np.zeros((w * BLOCK // 64, x.shape[1]), np.uint64)
    for j in range(BLOCK):
        word, bit = divmod(j * w, 64)
        v = x[j] & mask
        out[word] |= v << np.uint64(bit)
        if bit + w > 64:
            out[word + 1] |= v >> np.uint64(64 - bit)
    return np.ascontiguousarray(out.T).astype("<u8").view(np.uint8)


def _unpack(raw: np.ndarray, w: int) -> np.ndarray:
    words = np.ascontiguousarray(np.ascontiguousarray(raw).view("<u8").T)
    mask = np.uint64((1 << w) - 1)
    out = np.empty((BLOCK, words.shape[1]), np.uint32)
    for j in range(BLOCK):
        word, bit = divmod(j * w, 64)
        v = words[word] >> np.uint64(bit)
        if bit + w > 64:
            v |= words[word + 1] << np.uint64(64 - bit)
        out[j] = v & mask
    return out.T


def encode_ids(ids: np.ndarray, share: float = 0.9) -> tuple[np.ndarray, bytes]:
    """Block table and payload of the ids; the last block is filled with its last id."""
    n = len(ids)
    blocks = -(-n // BLOCK)
    table = np.zeros(blocks, _TABLE)
    if not blocks:
        return table, b""
    x = np.full(blocks * BLOCK, ids[-1], np.uint32)
    x[:n] = ids
    x = x.reshape(blocks, BLOCK)
    low = x.min(axis=1)
    x = x - low[:, None]
    typical = np.partition(x, int(share * (BLOCK - 1)), axis=1)[:, int(share * (BLOCK - 1))]
    width = np.zeros(blocks, np.uint8)
    for w in range(32):
        width += (typical >> w) > 0
    over = x >> np.minimum(width, 31)[:, None]
    over[width == 32] = 0
    table["low"], table["width"], table["patches"] = low, width, (over > 0).sum(axis=1)
    sizes = width.astype(np.int64) * (BLOCK // 8) + table["patches"].astype(np.int64) * 5
    table["start"] = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    out = np.zeros(int(sizes.sum()), np.uint8)
    for w in np.unique(width).tolist():
        at = np.flatnonzero(width == w)
        for lo in range(0, len(at) if w else 0, 2048):
            some = at[lo : lo + 2048]
            packed = _pack(np.ascontiguousarray(x[some].T).astype(np.uint64), w)
            out[table["start"][some].astype(np.int64)[:, None] + np.arange(packed.shape[1])] = packed
    b, p = np.nonzero(over)
    if len(b):
        first = np.concatenate([[0], np.cumsum(table["patches"].astype(np.int64))[:-1]])
        rank = np.arange(len(b)) - first[b]
        at = table["start"][b].astype(np.int64) + width[b].astype(np.int64) * (BLOCK // 8)
        out[at + rank] = p
        high = over[b, p].astype("<u4").view(np.uint8).reshape(-1, 4)
        out[(at + table["patches"][b] + rank * 4)[:, None] + np.arange(4)] = high
    return table, out.tobytes()


def decode_ids(table: np.ndarray, payload: np.ndarray, first: int = 0, last: int | None = None) -> np.ndarray:
    """Ids ``first <= position < last`` (to the end of the last block); only their blocks are read."""
    b0 = first // BLOCK
    t = table[b0 : len(table) if last is None else -(-last // BLOCK)]
    x = np.zeros((len(t), BLOCK), np.uint32)
    for w in np.unique(t["width"]).tolist():
        at = np.flatnonzero(t["width"] == w)
        for lo in range(0, len(at) if w else 0, 2048):
            some = at[lo : lo + 2048]
            raw = payload[t["start"][some].astype(np.int64)[:, None] + np.arange(w * (BLOCK // 8))]
            x[some] = _unpack(raw, w)
    patches = t["patches"].astype(np.int64)
    b = np.repeat(np.arange(len(t)), patches)
    if len(b):
        rank = np.arange(len(b)) - np.repeat(np.cumsum(patches) - patches, patches)
        at = t["start"][b].astype(np.int64) + t["width"][b].astype(np.int64) * (BLOCK // 8)
        high = np.ascontiguousarray(payload[(at + patches[b] + rank * 4)[:, None] + np.arange(4)]).view("<u4").ravel()
        x[b, payload[at + rank]] |= high << t["width"][b].astype(np.uint32)
    x += t["low"][:, None]
    return x.ravel()[first - b0 * BLOCK : None if last is None else last - b0 * BLOCK]


class FileWriter:
    """One file in the making: ids are encoded as they come, so only packed blocks are held."""

    STEP = 1 << 20  # ids encoded at a time, whole blocks

    def __init__(self, dtype: str) -> None:
        self.docs: list[np.ndarray] = []
        self.lengths: list[np.ndarray] = []
        self.tables: list[np.ndarray] = []
        self.payload: list[bytes] = []
        self.rest = np.zeros(0, dtype)
        self.ids = self.size = 0

    def add(self, doc_ids: np.ndarray, lengths: np.ndarray, ids: np.ndarray) -> None:
        self.docs.append(doc_ids)
        self.lengths.append(lengths)
        self.ids += len(ids)
        held = np.concatenate([self.rest, ids])
        whole = len(held) // self.STEP * self.STEP
        for at in range(0, whole, self.STEP):
            self._encode(held[at : at + self.STEP])
        self.rest = held[whole:].copy()

    def _encode(self, ids: np.ndarray) -> None:
        table, payload = encode_ids(ids)
        table["start"] += self.size
        self.tables.append(table)
        self.payload.append(payload)
        self.size += len(payload)

    def write(self, filesystem, path: str) -> tuple[int, int, int]:
        """Writes under another name and renames, so that a repeated or broken task leaves no half file;
        -> documents, ids, bytes."""
        self._encode(self.rest)
        docs, lengths, table = (np.concatenate(x) for x in (self.docs, self.lengths, self.tables))
        parts = [_HEAD.pack(MAGIC, len(docs), self.ids, len(table), self.size), docs.astype("<i8").tobytes(), lengths.astype("<i8").tobytes(), table.tobytes(), *self.payload]
        temporary = f"{path}.{uuid.uuid4().hex}.tmp"
        with filesystem.open_output_stream(temporary) as f:
            for part in parts:
                f.write(part)
        filesystem.move(temporary, path)
        return len(docs), self.ids, sum(map(len, parts))


def read_file(filesystem, path: str):
    with filesystem.open_input_file(path) as f:
        magic, docs, n, blocks, size = _HEAD.unpack(f.read(_HEAD.size))
        if magic != MAGIC:
            raise ValueError(f"{path} is no token file")
        doc_ids, lengths = (np.frombuffer(f.read(8 * docs), "<i8") for _ in range(2))
        table = np.frombuffer(f.read(blocks * _TABLE.itemsize), _TABLE)
        payload = np.frombuffer(f.read(size), np.uint8)
    return doc_ids, lengths, n, table, payload


def _open(root: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(root)


def with_ends(ids: np.ndarray, counts: np.ndarray, end_id: int) -> tuple[np.ndarray, np.ndarray]:
    """The ids of all rows, each row's followed by the end id, and the new counts."""
    counts = counts + 1
    out = np.empty(int(counts.sum()), ids.dtype)
    ends = np.zeros(len(out), bool)
    ends[np.cumsum(counts) - 1] = True
    out[ends], out[~ends] = end_id, ids
    return out, counts


def _encode_and_write(root: str, vocabulary: str, end_id: int, lower: bool, file_ids: int):
    """A task holds one range of doc_ids in order; it encodes them and closes a file at ``file_ids`` ids."""
    schema = pa.schema([("part", pa.int32()), ("piece", pa.int32()), ("path", pa.string()), ("docs", pa.int64()), ("ids", pa.int64()), ("bytes", pa.int64())])

    def kernel(batches):
        enc = encoder(vocabulary, lower)
        filesystem, base = _open(root)
        filesystem.create_dir(base, recursive=True)
        part, piece, out = TaskContext.get().partitionId(), 0, FileWriter(enc.type)

        def close():
            path = f"{base}/{part:08d}-{piece:05d}.tpf"
            docs, ids, size = out.write(filesystem, path)
            return pa.record_batch([[part], [piece], [path], [docs], [ids], [size]], schema=schema)

        for batch in batches:
            doc_ids = batch.column("doc_id").to_numpy()
            for lo, hi, ids, counts in enc.encode(batch.column("text")):
                ids, counts = with_ends(ids, counts, end_id)
                out.add(doc_ids[lo:hi].copy(), counts, ids)
                if out.ids >= file_ids:
                    yield close()
                    piece, out = piece + 1, FileWriter(enc.type)
        if out.ids:
            yield close()

    return kernel


def _read(root: str):
    def kernel(batches):
        filesystem, _ = _open(root)
        for batch in batches:
            for path, base in zip(batch.column("path").to_pylist(), batch.column("base").to_pylist()):
                doc_ids, lengths, n, table, payload = read_file(filesystem, path)
                ends = np.cumsum(lengths)
                step = 1 << 20  # ids decoded at a time, at whole documents
                at = 0
                while at < len(doc_ids):
                    upto = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + step, "right")))
                    first = int(ends[at - 1]) if at else 0
                    ids = decode_ids(table, payload, first, int(ends[upto - 1])).astype("<u4")
                    marks = np.concatenate([[first], ends[at:upto]]) - first
                    crc = [zlib.crc32(ids[a:b]) for a, b in zip(marks[:-1], marks[1:])]
                    yield pa.record_batch(
                        [pa.array(doc_ids[at:upto]), pa.array(base + first + marks[:-1]), pa.array(np.diff(marks)), pa.array(crc, pa.int64())],
                        names=["doc_id", "start", "n_tokens", "ids_crc32"],
                    )
                    at = upto

    return kernel


def write_token_files(docs: DataFrame, vocabulary: str, end_id: int = 0, lower: bool = False, part_docs: int = 20_000, most_parts: int = 20_000, file_ids: int = 1 << 25) -> tuple[str, DataFrame]:
    """Encodes ``docs(doc_id, text)`` and writes token files in ascending ``doc_id`` order.

    -> the folder and its manifest ``part, piece, path, docs, ids, bytes`` (a row per file, in file order). Texts
    are dealt by ranges of ``doc_id`` once; each task encodes and writes its range, so ids never travel. Rows of one
    ``doc_id`` are ordered by their text's hash and may be dealt to several tasks. A null text is empty (its end id
    only); repeated rows are written as often as they come, rows with a null ``doc_id`` first of all.
    """
    spark = docs.sparkSession
    root = scratch_path(spark, "tokens")
    parts = max(1, min(most_parts, -(-docs.count() // part_docs)))
    order = ["doc_id", "tie", "row"]
    rows = docs.select(F.coalesce("doc_id", F.lit(NO_ID)).alias("doc_id"), F.xxhash64("text").alias("tie"), F.monotonically_increasing_id().alias("row"), "text")
    dealt = rows.repartitionByRange(parts, *order).sortWithinPartitions(*order).select("doc_id", "text")
    files = dealt.mapInArrow(_encode_and_write(root, vocabulary, end_id, lower, file_ids), "part int, piece int, path string, docs long, ids long, bytes long")
    return root, materialize(files, "token-manifest")


def file_starts(manifest: DataFrame) -> DataFrame:
    """The manifest with ``base``, the ids of all files before: sums per part (at most ``most_parts`` rows), then within parts."""
    parts = manifest.groupBy("part").agg(F.sum("ids").alias("of_part"))
    before = parts.withColumn("before", F.sum("of_part").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1))).select("part", F.coalesce("before", F.lit(0)).alias("before"))
    own = F.sum("ids").over(Window.partitionBy("part").orderBy("piece").rowsBetween(Window.unboundedPreceding, -1))
    return manifest.withColumn("own", F.coalesce(own, F.lit(0))).join(F.broadcast(before), "part").withColumn("base", (F.col("before") + F.col("own")).cast("long")).drop("before", "own")


def read_token_files(root: str, manifest: DataFrame) -> DataFrame:
    """-> ``doc_id, start, n_tokens, ids_crc32`` decoded from the files; one task decodes one file at a time."""
    files = file_starts(manifest).select("path", "base").repartition(max(1, min(20_000, manifest.count())), "path")
    out = files.mapInArrow(_read(root), "doc_id long, start long, n_tokens long, ids_crc32 long")
    return out.withColumn("doc_id", F.nullif("doc_id", F.lit(NO_ID)))


def token_files(docs: DataFrame, vocabulary: str) -> DataFrame:
    """Writes the token files of ``docs`` and reads them back: ``doc_id, start, n_tokens, ids_crc32`` per document.

    An empty table writes no file and gives an empty result; other columns are ignored.
    """
    return read_token_files(*write_token_files(docs, vocabulary))
