"""Encoding with a public tokenizer file of the tokenizers library, a batch of texts at a time.

Texts are cut only where the tokenizer itself always cuts (before a space that stands before a visible character,
around a line feed between visible characters, between an ASCII letter and a mark of ``_MARKS``), so the pieces'
ids are the text's ids. The distinct pieces of a batch are found by Arrow, looked up in a bounded cache, and put
together as arrays. Unknown pieces go to the library: plain words in runs joined to one string where the ids can be told
apart again, all others as they are. A text that holds a special token's string, or that has white space of other kinds, goes to the library
as a whole, so that ids are those of ``encode(text, add_special_tokens=False)``.
"""

from __future__ import annotations

import os
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CACHE_PIECES = 200_000  # about 40 MB a worker
BATCH_CHARS = 2_000_000
_MARKS = ".,;:!?&#*%$|"
# white space by any of the regular expression dialects at work
_SPACE = r"\t-\r \x1c-\x1f\x{85}\x{a0}\x{1680}\x{180e}\x{2000}-\x{200b}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}\x{feff}"
_ODD_SPACE = rf"[ \n][{_SPACE}]|[{_SPACE}]\n|[ \n]\z|\A\n|\x00"
_MANY_MARKS = r"[^\x01-\x{ff}]"
_LOWER_WORD = re.compile(r"[a-zß-öø-ÿ]+")
_SPACED_WORD = re.compile(r" (?:[A-Za-zÀ-ÖØ-öø-ÿ]+|[0-9]+)")


class Encoder:
    """``lower``: the tokenizer lower-cases and drops white space, so ASCII letters are keyed in lower case."""

    def __init__(self, path: str, lower: bool) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.bare = self._bare(path, lower)
        self.is_plain = (_LOWER_WORD if lower else _SPACED_WORD).fullmatch
        self.between = " " if lower else ""
        self.lower = lower
        vocabulary = self.tokenizer.get_vocab()
        self.type = np.uint16 if max(vocabulary.values()) < 65536 else np.uint32
        special = [re.escape(t.content) for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.whole = "|".join([_MANY_MARKS if lower else _ODD_SPACE, *special])
        self.marks = np.zeros(max(vocabulary.values()) + 1, bool)
        self.marks[[i for t, i in vocabulary.items() if (t.endswith("</w>") if lower else t.startswith("Ġ"))]] = True
        self._forget()

    @staticmethod
    def _bare(path: str, lower: bool):
        """The tokenizer for runs of plain words, which need no normalising and are cut at spaces alone."""
        from tokenizers import Tokenizer
        from tokenizers.pre_tokenizers import ByteLevel, Sequence, Split

        bare = Tokenizer.from_file(path)
        if lower:
            bare.normalizer = None
        bare.pre_tokenizer = Sequence([Split(" ", "removed" if lower else "merged_with_next"), ByteLevel(add_prefix_space=False, use_regex=False)])
        return bare

    def _forget(self) -> None:
        self.cache: dict[str, int] = {}
        self.flat = np.zeros(1 << 20, self.type)
        self.ends = np.zeros(1 << 18, np.int64)  # where a piece's ids end in flat; they start where those before end
        self.used = self.pieces = 0

    def _store(self, pieces: list[str], counts: np.ndarray, ids: np.ndarray) -> None:
        while self.used + len(ids) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        while self.pieces + len(pieces) > len(self.ends):
            self.ends = np.concatenate([self.ends, np.zeros_like(self.ends)])
        self.flat[self.used : self.used + len(ids)] = ids
        self.ends[self.pieces : self.pieces + len(pieces)] = self.used + np.cumsum(counts)
        self.cache.update(zip(pieces, range(self.pieces, self.pieces + len(pieces))))
        self.used += len(ids)
        self.pieces += len(pieces)

    def _library(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the texts, one after the other, and how many each has."""
        found = [e.ids for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]
        counts = np.fromiter(map(len, found), np.int64, len(found))
        return np.concatenate([np.array(x, self.type) for x in found]) if found else np.zeros(0, self.type), counts

    def _learn(self, pieces: list[str]) -> None:
        plain, rest = [], []
        for w in pieces:
            (plain if self.is_plain(w) else rest).append(w)
        runs = [plain[at : at + 512] for at in range(0, len(plain), 512)]
        for run, encoded in zip(runs, self.bare.encode_batch_fast([self.between.join(run) for run in runs], add_special_tokens=False)):
            ids = np.array(encoded.ids, self.type)
            at = np.flatnonzero(self.marks[ids])
            if len(at) != len(run):
                rest += run
                continue
            edges = np.concatenate([[0], at + 1]) if self.lower else np.concatenate([at, [len(ids)]])
            self._store(run, np.diff(edges), ids)
        if rest:
            ids, counts = self._library(rest)
            self._store(rest, counts, ids)

    def _cut(self, texts: pa.Array) -> pa.Array:
        if self.lower:
            texts = pc.replace_substring(pc.replace_substring(pc.ascii_lower(texts), " ", "\0"), "\n", "\0")
        else:
            texts = pc.replace_substring(pc.replace_substring(texts, " ", "\0 "), "\n", "\0\n\0")
        return pc.split_pattern(pc.replace_substring_regex(texts, rf"([A-Za-z])([{re.escape(_MARKS)}])", "\\1\0\\2"), "\0")

    def _pieces(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        lists = self._cut(texts)
        offsets = lists.offsets.to_numpy()
        found = lists.values.slice(offsets[0], offsets[-1] - offsets[0]).dictionary_encode()
        distinct, at = found.dictionary.to_numpy(zero_copy_only=False).tolist(), found.indices.to_numpy()
        if self.pieces + len(distinct) > CACHE_PIECES:
            self._forget()
        known = self.cache
        unknown = [w for w in distinct if w not in known]
        if unknown:
            self._learn(unknown)
        slots = np.fromiter(map(known.__getitem__, distinct), np.int64, len(distinct))
        ends = self.ends[slots]
        starts = np.where(slots > 0, self.ends[slots - 1], 0)
        counts = (ends - starts)[at]
        upto = np.concatenate([[0], np.cumsum(counts)])
        ids = self.flat[np.repeat(starts[at] - upto[:-1], counts) + np.arange(upto[-1])]
        return ids, np.diff(upto[offsets - offsets[0]])

    def _encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        whole = pc.match_substring_regex(texts, self.whole).to_numpy(zero_copy_only=False)
        if not whole.any():
            return self._pieces(texts)
        ids, counts = self._pieces(texts.filter(pa.array(~whole)))
        own_ids, own = self._library(texts.filter(pa.array(whole)).to_pylist())
        out = np.zeros(len(texts), np.int64)
        out[~whole], out[whole] = counts, own
        mixed = np.empty(len(ids) + len(own_ids), self.type)
        is_own = np.repeat(whole, out)
        mixed[is_own], mixed[~is_own] = own_ids, ids
        return mixed, out

    def encode(self, texts: pa.Array):
        """Yields ``(first row, row after the last, ids one after the other, ids per row)`` of rows of bounded text; null is empty."""
        texts = pc.fill_null(texts.cast(pa.large_string()), "")
        ends = np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False))
        at = 0
        while at < len(texts):
            upto = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + BATCH_CHARS, "right")))
            some = texts.take(pa.array(np.arange(at, upto)))  # a copy: Arrow's kernels misread some slices
            yield (at, upto, *self._encode(some))
            at = upto
        pa.default_memory_pool().release_unused()

    def ids_of(self, texts: list[str | None]) -> list[np.ndarray]:
        """The ids of each text."""
        out: list[np.ndarray] = []
        for _, _, ids, counts in self.encode(pa.array(texts, pa.large_string())):
            out += np.split(ids, np.cumsum(counts)[:-1])
        return out


_ENCODERS: dict[tuple[str, bool], Encoder] = {}


def encoder(path: str, lower: bool) -> Encoder:
    if (path, lower) not in _ENCODERS:
        _ENCODERS[path, lower] = Encoder(path, lower)
    return _ENCODERS[path, lower]
