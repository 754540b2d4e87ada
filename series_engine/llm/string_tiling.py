"""Benchmark decontamination by greedy string tiling.

Documents and benchmark items are sequences of words. A document is compared with an item when they share a
seed, a run of ``least`` words. Then the longest common runs of unmarked words are marked again and again,
found by Karp-Rabin hashes that roll over the words, until none of ``least`` words is left. The share of the
item's words in tiles is its coverage, which reordered passages keep.
"""

from __future__ import annotations

import re
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import row_key, sliced, without

_WORD = re.compile(r"[^\W_]+")
_BASE = np.uint64(0x9E3779B97F4A7C15)


def words_of(text: str | None) -> list[str]:
    return _WORD.findall(text.lower()) if text else []


def rolling(codes: np.ndarray, width: int) -> np.ndarray:
    """Hash of every run of ``width`` codes; each power of the base rolls over the whole sequence at once."""
    n = len(codes) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    h = np.zeros(n, np.uint64)
    for k in range(width):
        h = h * _BASE + codes[k : k + n].astype(np.uint64) + np.uint64(1)
    return h


def _known(h: np.ndarray, known: np.ndarray) -> np.ndarray:
    """Positions of the hashes that ``known`` (ascending, not empty) holds: a binary search each, ``h`` is never sorted."""
    at = np.searchsorted(known, h)
    at[at == len(known)] = 0
    return np.flatnonzero(known[at] == h)


def tiles(doc: np.ndarray, item: np.ndarray, least: int) -> list[tuple[int, int, int]]:
    """Greedy tiles ``(start in doc, start in item, length)``: longest first, then leftmost in the item and document."""
    free_d, free_i = np.ones(len(doc), bool), np.ones(len(item), bool)
    out: list[tuple[int, int, int]] = []
    while True:
        at = defaultdict(list)
        for pos, h in enumerate(rolling(item, least).tolist()):
            if free_i[pos : pos + least].all():
                at[h].append(pos)
        if not at:
            return out
        hashes = rolling(doc, least)
        seeds = _known(hashes, np.array(sorted(at), np.uint64))
        best, found = least, []
        done: dict[int, int] = {}  # end reached on each diagonal: seeds within a match found before are skipped
        for s in seeds.tolist():
            if not free_d[s : s + least].all():
                continue
            for i in at[int(hashes[s])]:
                if s < done.get(s - i, -1):
                    continue
                n = 0
                while s + n < len(doc) and i + n < len(item) and free_d[s + n] and free_i[i + n] and doc[s + n] == item[i + n]:
                    n += 1
                done[s - i] = s + n
                if n > best:
                    best, found = n, []
                if n == best:
                    found.append((i, s))
        if not found:
            return out
        for i, s in sorted(found):
            if free_d[s : s + best].all() and free_i[i : i + best].all():
                free_d[s : s + best] = False
                free_i[i : i + best] = False
                out.append((s, i, best))


class Benchmark:
    """A block of items with its vocabulary and seed table."""

    def __init__(self, items: list[tuple[int, str]], least: int) -> None:
        self.least = least
        self.vocabulary: dict[str, int] = {}
        self.items: list[tuple[int, np.ndarray, int]] = []
        seeds = defaultdict(set)
        for item_id, text in items:
            words = words_of(text)
            codes = np.array([self.vocabulary.setdefault(w, len(self.vocabulary)) for w in words], np.int64)
            n = min(least, len(words))  # a shorter item is one seed
            if not n:
                continue
            for h in rolling(codes, n).tolist():
                seeds[n, h].add(len(self.items))
            self.items.append((item_id, codes, n))
        self.seeds = dict(seeds)
        self.by_width = {n: np.array(sorted(h for m, h in seeds if m == n), np.uint64) for n in {m for m, _ in seeds}}

    def matches(self, text: str | None, coverage: float) -> list[tuple[int, float, int]]:
        """``(item_id, share of the item's words in tiles, tiles)`` of the items covered at least so far."""
        get = self.vocabulary.get
        codes = np.array([get(w, -1) for w in words_of(text)], np.int64)
        hit: set[int] = set()
        for n, known in self.by_width.items():
            h = rolling(codes, n)
            if n == 1:
                h = h[codes >= 0]
            for x in h[_known(h, known)].tolist():
                hit |= self.seeds[n, x]
        out = []
        for k in sorted(hit):
            item_id, item, n = self.items[k]
            found = tiles(codes, item, n)
            share = sum(t[2] for t in found) / len(item)
            if share >= coverage:
                out.append((item_id, share, len(found)))
        return out


def _match(block: list[tuple[int, str]], least: int, coverage: float):
    made: list[Benchmark] = []

    def kernel(batches):
        if not made:
            made.append(Benchmark(block, least))
        for batch in sliced(batches):
            cols: list[list] = [[], [], [], [], []]
            for doc_id, key, text in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "row", "text"))):
                for found in made[0].matches(text, coverage):
                    for c, v in zip(cols, (doc_id, key, *found)):
                        c.append(v)
            types = (pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.int64())
            yield pa.record_batch([pa.array(c, t) for c, t in zip(cols, types)], names=["doc_id", "row", "item_id", "coverage", "tiles"])

    return kernel


def _blocks(benchmark: DataFrame, most_chars: int):
    """Items in blocks of bounded text; one block at a time is in the driver."""
    block, size = [], 0
    for r in benchmark.select("item_id", "text").where("text is not null").toLocalIterator():
        block.append((r["item_id"], r["text"]))
        size += len(r["text"])
        if size >= most_chars:
            yield block
            block, size = [], 0
    if block:
        yield block


def tiled(docs: DataFrame, benchmark: DataFrame, least: int = 5, coverage: float = 0.8, block_chars: int = 8_000_000) -> DataFrame:
    """``doc_id, row, item_id, coverage, tiles``: as ``contaminated``, with the row's key of its text."""
    out = None
    for block in _blocks(benchmark, block_chars):
        rows = docs.select("doc_id", row_key("text").alias("row"), "text")
        part = rows.mapInArrow(_match(block, least, coverage), "doc_id long, row long, item_id long, coverage double, tiles long")
        out = part if out is None else out.union(part)
    if out is None:
        out = docs.sparkSession.createDataFrame([], "doc_id long, row long, item_id long, coverage double, tiles long")
    return out


def contaminated(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """-> ``doc_id, item_id, coverage, tiles``: items whose words are covered to ``coverage`` by a document's tiles.

    The benchmark is a stated query set: it goes to the tasks in blocks of ``block_chars`` characters, each
    against all documents. Words are letters and digits in lower case. Null or wordless texts and items match
    nothing; an item of fewer than ``least`` words must occur as a whole; repeated items and rows count each
    for itself; empty tables give an empty result.
    """
    return tiled(docs, benchmark, **options).drop("row")


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """Rows of ``docs`` that cover no benchmark item, all columns kept.

    The verdict is on a row's own text: rows that share its ``doc_id`` (a null one too) but not its text are judged
    for themselves, rows that repeat both go together. Null and wordless texts stay; empty tables change nothing.
    """
    return without(docs, tiled(docs, benchmark, **options), ["text"], "contaminated")
