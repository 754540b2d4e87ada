"""Hierarchical multi-length packing.

Every task packs its own documents, so nothing is shuffled. Whole windows are cut from long documents. What is
left of a document is routed to the smallest context tier (a power of two) that holds it. Tiers are packed from
the longest down: the longest tail opens a sequence of its tier, the gap takes the longest tails that fit from
its own and shorter tiers, and the last of the gap a piece cut from the shortest tail, so sequences are full. The few
tails left when the task ends are cut along the powers of two of their total, so their sequences are full too.
Sequences of a tier are dealt to step groups of equal token counts.
"""

from __future__ import annotations

import zlib
from bisect import bisect_right, insort

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from .patched_blocks import with_ends
from .tokens import encoder

_NAMES = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "context", "step_group"]
_SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, context int, step_group long"


class Packer:
    """Takes pieces ``(length, document, start)``; gives full sequences of them."""

    def __init__(self, window: int, smallest: int = 64, pool: int = 4096) -> None:
        self.window, self.pool = window, pool
        self.tiers = [window >> k for k in range(window.bit_length()) if window >> k >= smallest]
        self.tails: list[tuple[int, object, int]] = []  # ascending by length

    def keep(self, doc, length: int, start: int):
        """Takes a document's tail; yields sequences when the pool is full."""
        if length:
            insort(self.tails, (length, doc, start), key=lambda x: x[0])
            if len(self.tails) >= self.pool:
                yield from self._pack(self.pool // 2)

    def tier(self, length: int) -> int:
        return min((t for t in self.tiers if t >= length), default=self.window)

    def _fill(self, size: int):
        """One sequence of exactly ``size`` tokens from tails that hold at least as many."""
        out, gap = [], size
        while gap:
            k = bisect_right(self.tails, gap, key=lambda x: x[0]) - 1
            if k >= 0:
                piece = self.tails.pop(k)
            else:  # the shortest tail is longer than the gap: cut it
                n, doc, start = self.tails.pop(0)
                piece = (gap, doc, start)
                insort(self.tails, (n - gap, doc, start + gap), key=lambda x: x[0])
            out.append(piece)
            gap -= piece[0]
        return size, out

    def _pack(self, keep: int):
        total = sum(n for n, _, _ in self.tails)
        while len(self.tails) > keep and total >= (size := self.tier(self.tails[-1][0])):
            yield self._fill(size)
            total -= size

    def finish(self):
        yield from self._pack(0)
        total = sum(n for n, _, _ in self.tails)
        for bit in reversed(range(total.bit_length())):
            if total >> bit & 1:
                yield self._fill(1 << bit)


def pack_lengths(lengths: list[int], window: int = 2048) -> list[tuple[int, list[tuple[int, int, int]]]]:
    """Sequences ``(context, [(length, document, start)])`` of documents given by their lengths."""
    packer = Packer(window)
    out = []
    for k, n in enumerate(lengths):
        cut = n - n % window
        out += [(window, [(window, k, start)]) for start in range(0, cut, window)]
        out += packer.keep(k, n - cut, cut)
    return out + list(packer.finish())


def _pack(path: str, end_id: int, window: int, group_tokens: int):
    def kernel(batches):
        enc = encoder(path, True)
        packer = Packer(window)
        base = TaskContext.get().partitionId() << 40
        count, per_tier = 0, {}

        def rows(sequences):
            nonlocal count
            cols: list[list] = [[] for _ in _NAMES]
            for context, pieces in sequences:
                used = per_tier[context] = per_tier.get(context, -1) + 1
                group = base | (context.bit_length() << 32) | used * context // group_tokens
                offset = 0
                for n, doc, start in pieces:
                    doc_id, ids, total, first = doc
                    crc = zlib.crc32(np.ascontiguousarray(ids[start - first : start - first + n], "<u4"))
                    for c, v in zip(cols, (doc_id, start, n, crc, total, base | count, offset, context, group)):
                        c.append(v)
                    offset += n
                count += 1
            types = [pa.int64()] * 7 + [pa.int32(), pa.int64()]
            return pa.record_batch([pa.array(c, t) for c, t in zip(cols, types)], names=_NAMES)

        for batch in batches:
            doc_ids = batch.column("doc_id").to_pylist()
            for lo, hi, flat, counts in enc.encode(batch.column("text")):
                flat, counts = with_ends(flat, counts, end_id)
                ends = np.cumsum(counts).tolist()
                sequences = []
                for doc_id, n, end in zip(doc_ids[lo:hi], counts.tolist(), ends):
                    cut = n - n % window
                    if cut:
                        whole = (doc_id, flat[end - n : end - n + cut], n, 0)
                        sequences += [(window, [(window, whole, start)]) for start in range(0, cut, window)]
                    sequences += packer.keep((doc_id, flat[end - n + cut : end].copy(), n, cut), n - cut, cut)
                    if len(sequences) >= 4096:
                        yield rows(sequences)
                        sequences = []
                yield rows(sequences)
        yield rows(packer.finish())

    return kernel


def pack_documents(docs: DataFrame, vocabulary: str, end_id: int = 1, window: int = 2048, step_sequences: int = 8) -> DataFrame:
    """``docs(doc_id, text)`` -> one row per piece: ``doc_id, start, length, ids_crc32, doc_tokens, sequence_id,
    offset, context, step_group``.

    A null or empty text is its end id alone. Every id lies in one piece; every sequence holds exactly
    ``context`` tokens, a power of two up to ``window``, so there is no padding. Sequence ids are unique, not
    dense: the task's number stands above its own count. Repeated rows are packed as often as they come, other
    columns are ignored, an empty table gives no rows. The result follows the partitioning of ``docs``.
    """
    return docs.select("doc_id", "text").mapInArrow(_pack(vocabulary, end_id, window, window * step_sequences), _SCHEMA)
