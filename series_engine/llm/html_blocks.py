"""Main text of web pages: flat text blocks classified by a decision tree.

A page is cut into blocks at block-level tags. A block's features are its word count and link density, those of
its neighbours, and whether markup names its surroundings as article or as page furniture. A small labelled
table trains the tree; accepted blocks are joined in page order.
"""

from __future__ import annotations

import html
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import sliced

_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^<>\"']|\"[^\"]*\"|'[^']*')*+)>|<![^>]*>|<\?[^>]*>", re.S)
_ATTRIBUTE = re.compile(r"""(?:\b(class|id|role)|\b(hidden)\b)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""", re.I)
_SPACE = re.compile(r"\s+")

# fixed values: HTML tag groups
_INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data dfn em font i img ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr del".split())
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_DROPPED = frozenset("script style noscript template iframe object svg canvas math head title select option textarea button audio video".split())
_RAW = frozenset("script style textarea title".split())
_FURNITURE_TAGS = frozenset("nav footer aside form menu dialog".split())
_ARTICLE_TAGS = frozenset("article main".split())
_FURNITURE = re.compile(r"(?:^|[^a-z])(?:ads?|adverts?|advertisement|advertising|banner|sponsor(?:ed)?|promo|nav|navbar|navigation|menu|breadcrumbs?|sidebar|side-bar|footer|header|masthead|comments?|commentlist|disqus|reply|replies|respond|cookies?|consent|gdpr|notice|popup|modal|newsletter|subscribe|share|sharing|social|related|recommended|widget|toolbar|pagination|pager|login|signup|search|copyright|legal)(?:$|[^a-z])", re.I)
_FURNITURE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert menu".split())

#: word count, link density, the same of the block before and after, in an article, in furniture; 1 for main text
LABELLED = np.array([
    [1, 1.00, 0, 0.00, 1, 1.00, 0, 1, 0], [1, 1.00, 1, 1.00, 1, 1.00, 0, 1, 0], [2, 1.00, 1, 1.00, 9, 0.00, 0, 1, 0], [9, 0.00, 1, 1.00, 12, 0.00, 0, 1, 0],
    [14, 0.00, 0, 0.00, 80, 0.00, 0, 1, 0], [8, 0.00, 60, 0.00, 0, 0.00, 0, 1, 0], [30, 0.10, 45, 0.00, 0, 0.00, 0, 1, 0], [55, 0.00, 70, 0.00, 12, 0.00, 0, 1, 0],
    [40, 0.05, 20, 0.00, 33, 0.00, 1, 1, 0], [5, 0.60, 90, 0.00, 4, 0.70, 1, 1, 0], [120, 0.00, 80, 0.00, 5, 0.00, 1, 1, 0], [3, 0.00, 40, 0.00, 2, 0.00, 1, 1, 0],
    [10, 0.00, 7, 0.00, 60, 0.00, 1, 0, 1], [45, 0.00, 10, 0.00, 80, 0.00, 1, 0, 1], [1, 0.00, 50, 0.00, 90, 0.00, 1, 0, 1], [2, 0.00, 1, 0.00, 1, 0.00, 1, 0, 1],
    [200, 0.02, 30, 0.00, 8, 0.00, 1, 0, 1], [12, 0.30, 80, 0.00, 60, 0.00, 1, 0, 1], [60, 0.10, 2, 0.00, 9, 0.00, 1, 0, 1], [4, 1.00, 70, 0.00, 65, 0.00, 1, 0, 1],
    [6, 0.00, 5, 1.00, 40, 0.00, 1, 0, 1], [25, 0.00, 8, 0.00, 9, 0.00, 1, 0, 1], [7, 0.00, 30, 0.00, 0, 0.00, 1, 0, 1], [90, 0.50, 30, 0.00, 20, 0.00, 1, 0, 1],
    [1, 0.00, 5, 0.00, 2, 0.50, 1, 0, 1], [3, 0.00, 2, 1.00, 1, 1.00, 1, 0, 1], [15, 0.00, 40, 0.00, 3, 1.00, 1, 0, 1], [2, 0.00, 3, 0.70, 4, 0.40, 1, 0, 1], [5, 0.80, 6, 0.90, 5, 1.00, 1, 0, 1],
    [1, 1.00, 30, 0.00, 2, 0.60, 1, 0, 1], [40, 0.60, 3, 0.50, 6, 0.80, 1, 0, 1], [70, 0.00, 1, 0.90, 1, 0.90, 1, 0, 1], [4, 0.50, 8, 0.00, 7, 0.30, 1, 0, 1], [1, 0.00, 0, 0.00, 1, 0.50, 1, 0, 1],
    [80, 0.00, 4, 0.50, 60, 0.00, 0, 0, 1], [35, 0.05, 60, 0.00, 40, 0.00, 0, 0, 1], [120, 0.10, 1, 1.00, 2, 1.00, 0, 0, 1], [22, 0.00, 90, 0.00, 75, 0.10, 0, 0, 1],
    [8, 0.00, 50, 0.00, 70, 0.00, 0, 0, 1], [12, 0.00, 40, 0.00, 33, 0.00, 0, 0, 1], [6, 0.00, 3, 0.80, 110, 0.00, 0, 0, 1], [16, 0.10, 25, 0.00, 60, 0.00, 0, 0, 1],
    [10, 0.00, 0, 0.00, 0, 0.00, 0, 0, 1], [3, 0.00, 0, 0.00, 70, 0.00, 0, 0, 1], [3, 0.00, 1, 1.00, 70, 0.00, 0, 0, 1], [2, 0.00, 40, 0.00, 60, 0.00, 0, 0, 1],
    [4, 0.00, 35, 0.00, 20, 0.00, 0, 0, 1], [1, 0.00, 0, 0.00, 0, 0.00, 0, 0, 1], [5, 0.00, 50, 0.00, 0, 0.00, 0, 0, 1], [6, 0.00, 12, 0.00, 9, 0.00, 0, 0, 1],
    [9, 0.00, 1, 1.00, 2, 1.00, 0, 0, 1], [3, 0.00, 2, 0.00, 4, 0.00, 0, 0, 1], [7, 0.20, 30, 0.00, 40, 0.00, 0, 0, 1], [12, 0.00, 2, 1.00, 0, 0.00, 0, 0, 1],
    [1, 1.00, 1, 1.00, 1, 1.00, 0, 0, 0], [3, 1.00, 2, 1.00, 4, 1.00, 0, 0, 0], [6, 0.90, 80, 0.00, 5, 1.00, 0, 0, 0],
    [2, 0.50, 4, 0.50, 6, 0.40, 0, 0, 0], [30, 0.80, 20, 0.90, 15, 0.70, 0, 0, 0], [9, 0.60, 3, 1.00, 40, 0.00, 0, 0, 0], [2, 1.00, 3, 0.00, 1, 0.00, 0, 0, 0],
    [14, 0.70, 60, 0.00, 50, 0.00, 0, 0, 0], [7, 0.60, 4, 0.70, 3, 0.60, 0, 0, 0], [50, 0.75, 6, 0.50, 2, 1.00, 0, 0, 0], [4, 0.75, 0, 0.00, 2, 1.00, 0, 0, 0],
])


def train_tree(table: np.ndarray, least: int = 1, depth: int = 8):
    """CART with Gini impurity; ties go to the first feature and the lowest threshold. ``(feature, cut, low, high)`` or a label."""
    x, y = table[:, :-1], table[:, -1]
    if depth == 0 or len(set(y)) == 1:
        return int(y.mean() >= 0.5)
    best = None
    for f in range(x.shape[1]):
        values = np.unique(x[:, f])
        for cut in (values[1:] + values[:-1]) / 2:
            low = y[x[:, f] <= cut]
            high = y[x[:, f] > cut]
            if min(len(low), len(high)) < least:
                continue
            impurity = sum(len(p) * 2 * p.mean() * (1 - p.mean()) for p in (low, high))
            if best is None or impurity < best[0] - 1e-12:
                best = (impurity, f, cut)
    if best is None:
        return int(y.mean() >= 0.5)
    _, f, cut = best
    below = x[:, f] <= cut
    return f, float(cut), train_tree(table[below], least, depth - 1), train_tree(table[~below], least, depth - 1)


def classify(tree, row) -> int:
    while not isinstance(tree, int):
        f, cut, low, high = tree
        tree = low if row[f] <= cut else high
    return tree


def text_blocks(page: str) -> list[tuple[str, int, int, bool, bool]]:
    """``(text, words, words in links, in article, in furniture)`` of each block that has text."""
    blocks: list[tuple[str, int, int, bool, bool]] = []
    stack: list[tuple[str, bool, bool]] = []  # tag, opens furniture, opens an article
    pieces: list[str] = []
    linked: list[str] = []
    links = furniture = article = dropped = 0
    at = 0

    def close():
        text = _SPACE.sub(" ", html.unescape("".join(pieces))).strip()
        if text:
            n = text.count(" ") + 1
            in_links = len(html.unescape(" ".join(linked)).split())
            blocks.append((text, n, min(n, in_links), article > 0, furniture > 0))
        pieces.clear()
        linked.clear()

    n = len(page)
    while at < n:
        m = _TAG.search(page, at)
        end = m.start() if m else n
        if end > at and not dropped:
            data = page[at:end]
            cut = data.rfind("<") if not m else -1
            if cut >= 0 and re.match(r"<(?:[/a-zA-Z!]|\Z)", data[cut:]):
                data = data[:cut]  # the page breaks off inside a tag
            pieces.append(data)
            if links:
                linked.append(data)
        if not m:
            break
        at = m.end()
        if m[2] is None:
            continue
        tag, closing = m[2].lower(), bool(m[1])
        if closing:
            if tag == "a":
                links = max(0, links - 1)
            if tag not in _INLINE:
                close()
            if any(tag == t for t, _, _ in stack):
                while stack:
                    t, f, a = stack.pop()
                    furniture -= f
                    article -= a
                    dropped -= t in _DROPPED
                    if t == tag:
                        break
            continue
        if tag == "a":
            links += 1
        if tag == "br":
            pieces.append(" ")
        if tag not in _INLINE:
            close()
        if tag in _RAW:
            stop = re.compile(rf"</{tag}\s*>", re.I).search(page, at)
            at = stop.end() if stop else n
            continue
        if tag in _VOID or m[3].rstrip().endswith("/"):
            continue
        if tag in _INLINE and tag not in ("span",):
            continue
        names = roles = ""
        hidden = False
        if m[3]:
            for x in _ATTRIBUTE.finditer(m[3]):
                value = x[3] or x[4] or x[5] or ""
                if x[2]:
                    hidden = True
                elif x[1].lower() == "role":
                    roles = value.lower()
                else:
                    names += " " + value
        is_furniture = tag in _FURNITURE_TAGS or hidden or roles in _FURNITURE_ROLES or bool(names and tag not in ("body", "html", *_ARTICLE_TAGS) and _FURNITURE.search(names))
        is_furniture = is_furniture or (tag == "header" and not article)
        is_article = tag in _ARTICLE_TAGS or roles in ("main", "article")
        if tag == "p" and stack and stack[-1][0] == "p":  # a paragraph ends the one before it
            _, f, a = stack.pop()
            furniture -= f
            article -= a
        if tag == "li" and stack and stack[-1][0] == "li":
            _, f, a = stack.pop()
            furniture -= f
            article -= a
        stack.append((tag, is_furniture, is_article))
        furniture += is_furniture
        article += is_article
        dropped += tag in _DROPPED
    close()
    return blocks


_TREE = train_tree(LABELLED)


def main_text(page: str | None, tree=_TREE) -> str:
    blocks = text_blocks(page or "")
    has_article = any(b[3] for b in blocks)
    out = []
    density = [b[2] / b[1] for b in blocks]
    for k, (text, n, _, article, furniture) in enumerate(blocks):
        before = (blocks[k - 1][1], density[k - 1]) if k else (0, 0.0)
        after = (blocks[k + 1][1], density[k + 1]) if k + 1 < len(blocks) else (0, 0.0)
        if has_article and not article:
            continue  # a page that marks its article has its text there
        if classify(tree, (n, density[k], *before, *after, article, furniture)):
            out.append(text)
    return "\n".join(out)


def _extract(batches):
    for batch in sliced(batches):
        texts = [main_text(t) for t in batch.column("html").to_pylist()]
        cols = [batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())]
        yield pa.record_batch(cols, names=["page_id", "url", "text", "n_chars"])


def extract_text(pages: DataFrame) -> DataFrame:
    """``pages(page_id, url, html)`` -> ``page_id, url, text, n_chars``; one row per input row.

    A null or empty page, and one without main text, has an empty text. Malformed and cut-off pages are read as
    far as they go. Other columns are ignored; an empty table gives an empty result.
    """
    return pages.select("page_id", F.col("url").cast("string").alias("url"), "html").mapInArrow(_extract, "page_id long, url string, text string, n_chars long")
