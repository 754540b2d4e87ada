"""Personal data with offset-preserving deobfuscation.

Plain identifiers are found in the text itself. Then a chain of transducers rewrites the text (look-alike
characters, spelled digits, at/dot disguises), each step keeping for every output character the span of source
characters it came from. Identifiers found in the rewritten text are mapped back to source spans and added
where they don't overlap a plain one of their kind.
"""

from __future__ import annotations

import hashlib
import re
import unicodedata

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import sliced

KINDS = ("email", "ip", "card", "phone")

_LOCAL = frozenset("abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
# a run of digits that fails as a whole fails at each of its digits, so only its start is tried
_IP = re.compile(r"(?<![0-9])[0-9]++(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_NOT_DIGITS = re.compile(r"[^0-9]+")


def _emails(text: str):
    at = text.find("@")
    free = 0
    while at >= 0:
        start = at
        while start > free and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            free = m.end()
            yield start, free
        at = text.find("@", max(at + 1, free))


def _luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d)
    return total % 10 == 0


def plain_spans(text: str) -> dict[str, list[tuple[int, int]]]:
    """Leftmost non-overlapping matches per kind; a match that fails its test is dropped and not retried."""
    out = {"email": list(_emails(text)), "ip": [], "card": [], "phone": []}
    for m in _IP.finditer(text):
        if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split(".")):
            out["ip"].append(m.span())
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 13:
            d = _NOT_DIGITS.sub("", m[0])
            if 13 <= len(d) <= 19 and _luhn(d):
                out["card"].append(m.span())
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 9 <= len(_NOT_DIGITS.sub("", m[0])) <= 15:
                out["phone"].append(m.span())
    return out


# fixed values: letters of other scripts that look like Latin ones, and what they look like
_LOOKALIKES = dict(zip("АВЕКМНОРСТХаеорсухіјѕԁһԛԝΑΒΕΖΗΙΚΜΝΟΡΤΥΧονɡ", "ABEKMHOPCTXaeopcyxijsdhqwABEZHIKMNOPTYXovg"))
_OTHER = {"․": ".", "。": ".", "｡": ".", "‧": ".", "‐": "-", "‑": "-", "‒": "-", "–": "-", "−": "-", "﹣": "-", " ": " ", " ": " ", " ": " ", " ": " ", "﹫": "@"}
_DELETED = frozenset("­​‌‍⁠﻿")
_DIGIT_WORDS = {w: str(d) for d, w in enumerate("zero one two three four five six seven eight nine".split())} | {"oh": "0"}

_WORD = "|".join(_DIGIT_WORDS)
_SPELLED = re.compile(rf"(?<![^\W_])(?:(?:{_WORD})(?:[ \-.]?(?:{_WORD}|dot|point|plus|dash|[0-9+])(?![^\W\d_]))+)(?![^\W_])", re.I)
_SPELLED_ITEM = re.compile(rf"(?P<digit>{_WORD})|(?P<dot>[ ]?(?:dot|point)[ ]?)|(?P<plus>plus)|(?P<dash>dash)|(?P<gap>[ \-])|(?P<as_is>.)", re.I | re.S)
_PLUS_WORD = re.compile(rf"(?<![^\W_])plus[ ]?(?=[0-9]|(?:{_WORD})(?![^\W_]))", re.I)
_AT = re.compile(r"[ ]?[\[({<][ ]?(?:at|@)[ ]?[\])}>][ ]?", re.I)
_DOT = re.compile(r"[ ]?[\[({<][ ]?(?:dot|\.)[ ]?[\])}>][ ]?", re.I)
# bare words are read as disguises only in the full shape of an address: name at host dot domain
_BARE = re.compile(r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]+(?:( at )|@)[A-Za-z0-9-]+(?:(?: dot |\.)[A-Za-z0-9-]+)+(?![A-Za-z0-9-])", re.I)
_BARE_ITEM = re.compile(r" at | dot ", re.I)


class Traced:
    """A text whose every character knows its source span."""

    def __init__(self, text: str, start: list[int] | None = None, end: list[int] | None = None) -> None:
        self.text = text
        self.start = list(range(len(text))) if start is None else start
        self.end = list(range(1, len(text) + 1)) if end is None else end

    def rewrite(self, edits: list[tuple[int, int, str]]) -> Traced:
        """Replace the ordered, disjoint spans; a replacement stands for all source characters of its span."""
        if not edits:
            return self
        text, start, end, at = [], [], [], 0
        for lo, hi, new in edits:
            text.append(self.text[at:lo])
            start += self.start[at:lo]
            end += self.end[at:lo]
            text.append(new)
            start += [self.start[lo]] * len(new)
            end += [self.end[hi - 1]] * len(new)
            at = hi
        text.append(self.text[at:])
        return Traced("".join(text), start + self.start[at:], end + self.end[at:])


def _looks(c: str) -> str | None:
    if c in _DELETED:
        return ""
    if c in _LOOKALIKES or c in _OTHER:
        return _LOOKALIKES.get(c) or _OTHER[c]
    if "！" <= c <= "～":
        return chr(ord(c) - 0xFEE0)
    if c.isdecimal():
        return str(unicodedata.decimal(c))
    wide = unicodedata.normalize("NFKC", c)
    return wide if len(wide) == 1 and wide.isascii() and wide.isalnum() else None


_ODD: dict[str, str | None] = {}


def _look_alikes(t: Traced) -> Traced:
    odd = {c for c in set(t.text) if not c.isascii()}
    for c in odd - _ODD.keys():
        _ODD[c] = _looks(c)
    odd = {c for c in odd if _ODD[c] is not None}
    if not odd:
        return t
    found = re.finditer("[" + re.escape("".join(sorted(odd))) + "]", t.text)
    return t.rewrite([(m.start(), m.end(), _ODD[m[0]]) for m in found])


def _spelled(t: Traced) -> Traced:
    edits = [(m.start(), m.end(), "+") for m in _PLUS_WORD.finditer(t.text)]
    t = t.rewrite(edits)
    edits = []
    for m in _SPELLED.finditer(t.text):
        if sum(1 for x in _SPELLED_ITEM.finditer(m[0]) if x["digit"]) < 2:
            continue
        for x in _SPELLED_ITEM.finditer(m[0]):
            lo, hi = m.start() + x.start(), m.start() + x.end()
            new = {"digit": lambda: _DIGIT_WORDS[x[0].lower()], "dot": lambda: ".", "plus": lambda: "+", "dash": lambda: "-", "gap": lambda: ""}.get(x.lastgroup, lambda: x[0])()
            edits.append((lo, hi, new))
    return t.rewrite(edits)


def _at_dot(t: Traced) -> Traced:
    t = t.rewrite([(m.start(), m.end(), "@") for m in _AT.finditer(t.text)])
    t = t.rewrite([(m.start(), m.end(), ".") for m in _DOT.finditer(t.text)])
    edits = []
    for m in _BARE.finditer(t.text):
        for x in _BARE_ITEM.finditer(m[0]):
            edits.append((m.start() + x.start(), m.start() + x.end(), "@" if "a" in x[0].lower() else "."))
    return t.rewrite(edits)


def added_spans(text: str, plain: dict[str, list[tuple[int, int]]]) -> dict[str, list[tuple[int, int]]]:
    """Source spans of identifiers that only the rewritten text shows."""
    out: dict[str, list[tuple[int, int]]] = {k: [] for k in KINDS}
    t = _at_dot(_spelled(_look_alikes(Traced(text)) if not text.isascii() else Traced(text)))
    if t.text == text:
        return out
    for kind, spans in plain_spans(t.text).items():
        taken = plain[kind]
        for lo, hi in spans:
            a, b = min(t.start[lo:hi]), max(t.end[lo:hi])
            if not any(x < b and a < y for x, y in taken):
                out[kind].append((a, b))
    return out


def find_spans(text: str | None) -> tuple[dict, dict]:
    text = text or ""
    plain = plain_spans(text)
    return plain, added_spans(text, plain)


def _line(spans: dict[str, list[tuple[int, int]]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k in KINDS for a, b in sorted(spans[k]))


def _find(batches):
    for batch in sliced(batches):
        rows = [find_spans(t) for t in batch.column("text").to_pylist()]
        cols = [batch.column("doc_id")]
        cols += [pa.array([len(p[k]) for p, _ in rows], pa.int64()) for k in KINDS]
        cols += [pa.array([hashlib.sha256(_line(p).encode()).hexdigest() for p, _ in rows], pa.string())]
        cols += [pa.array([_line({k: p[k] + a[k] for k in KINDS}) for p, a in rows], pa.string())]
        cols += [pa.array([sum(map(len, a.values())) for _, a in rows], pa.int64())]
        yield pa.record_batch(cols, names=["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_added"])


def find_pii(docs: DataFrame) -> DataFrame:
    """``docs(doc_id, text)`` -> ``doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_added``.

    Counts and ``base_sha256`` are of the plain spans, ``spans`` holds all. One row per input row; a null text
    counts as empty (no spans, empty ``spans``, the hash of nothing). Texts are scanned whole; other columns
    are ignored; an empty table gives an empty result.
    """
    return docs.select("doc_id", "text").mapInArrow(
        _find, "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long"
    )


def mask_text(text: str | None) -> str | None:
    """The text with every span replaced by its kind in square brackets; overlapping spans become one."""
    if not text:
        return text
    plain, added = find_spans(text)
    spans = sorted((a, -b, k) for k in KINDS for a, b in plain[k] + added[k])
    if not spans:
        return text
    out, at = [], 0
    for a, b, k in spans:
        b = -b
        if a >= at:
            out += [text[at:a], f"[{k.upper()}]"]
        at = max(at, b)
    return "".join(out) + text[at:]


def mask_pii(docs: DataFrame) -> DataFrame:
    """``docs`` with ``text`` masked (and ``n_chars`` counted anew where there is one); all else as it was."""
    names = docs.columns
    at = names.index("text")

    def kernel(batches):
        for batch in sliced(batches):
            old = batch.column(at).to_pylist()
            cols = list(batch.columns)
            cols[at] = pa.array([mask_text(t) for t in old], pa.string())
            yield pa.record_batch(cols, names=names)

    out = docs.mapInArrow(kernel, docs.schema)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in names else out
