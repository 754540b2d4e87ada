"""Distances between series and lower bounds from their words."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from .breakpoints import regions

SLACK = 1e-9  # bounds are compared with this relative slack


def ed2(a: Column, b: Column) -> Column:
    """Squared Euclidean distance."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, d: s + d)


def lbd2(means: Column, word: Column, n: int, w: int, mode: str = "table", cardinality: int = 256, scale: bool = True) -> Column:
    """Squared lower bound between a query's segment means and a word."""
    low, high = regions(cardinality, mode)
    lows = F.array(*[F.lit(float(x)) for x in low])
    highs = F.array(*[F.lit(float(x)) for x in high])
    gap = lambda m, s: F.greatest(F.get(lows, s) - m, m - F.get(highs, s), F.lit(0.0))
    return F.aggregate(F.zip_with(means, word, lambda m, s: gap(m, s) * gap(m, s)), F.lit(0.0), lambda t, g: t + g) * (n / w if scale else 1.0)


def correlation(d2: Column, n: int) -> Column:
    """Pearson correlation of z-normalised series from their squared distance."""
    return 1 - d2 / (2 * n)


def gap_table(paa: np.ndarray, n: int, mode: str, cardinality: int, scale: bool = True) -> np.ndarray:
    """``(queries, w, cardinality)``: weighted squared gap of each query mean to each symbol's region."""
    low, high = regions(cardinality, mode)
    gap = np.maximum(0, np.maximum(low - paa[:, :, None], paa[:, :, None] - high))
    return gap * gap * (n / paa.shape[1] if scale else 1.0)


def word_bounds(table: np.ndarray, words: np.ndarray) -> np.ndarray:
    """Squared bounds of one query's gap table to ``(rows, w)`` words."""
    return table[np.arange(words.shape[1]), words].sum(axis=1)


def query_bounds(paa: np.ndarray, words: np.ndarray, n: int, mode: str, cardinality: int) -> np.ndarray:
    """As ``word_bounds`` of one query, whose gap table is made only for more rows than it has columns."""
    if len(words) >= cardinality:
        return word_bounds(gap_table(paa[None], n, mode, cardinality)[0], words)
    low, high = regions(cardinality, mode)
    gap = np.maximum(0, np.maximum(low[words] - paa, paa - high[words]))
    return (gap * gap * (n / words.shape[1])).sum(axis=1)


def word_bounds_stopping(table: np.ndarray, words: np.ndarray, limit: float) -> tuple[np.ndarray, np.ndarray, int]:
    """Bounds that stop at ``limit``: ``(partial sums, stopped, segments evaluated)``. A stopped sum isn't the bound."""
    total, live, evaluated = np.zeros(len(words)), np.arange(len(words)), 0
    for s in range(words.shape[1]):
        if not len(live):
            break
        total[live] += table[s, words[live, s]]
        evaluated += len(live)
        live = live[total[live] <= limit]
    stopped = total > limit
    return total, stopped, evaluated


def node_edges(prefix: np.ndarray, bits: np.ndarray, mode: str, cardinality: int) -> tuple[np.ndarray, np.ndarray]:
    """Edges of regions of mixed resolution: the outer edges of the symbols below them."""
    low, high = regions(cardinality, mode)
    full = cardinality.bit_length() - 1
    first = prefix << (full - bits)
    return low[first], high[first + (1 << (full - bits)) - 1]


def node_bounds(paa: np.ndarray, low: np.ndarray, high: np.ndarray, n: int, scale: bool = True) -> np.ndarray:
    """``(queries, nodes)`` squared bounds, summed segment by segment."""
    total, gap, over = (np.zeros((len(paa), len(low))) for _ in range(3))
    for s in range(paa.shape[1]):
        np.subtract(low[:, s], paa[:, s, None], out=gap)
        np.subtract(paa[:, s, None], high[:, s], out=over)
        np.maximum(gap, over, out=gap)
        np.maximum(gap, 0, out=gap)
        gap *= gap
        total += gap
    return total * (n / paa.shape[1] if scale else 1.0)


def word_to_word(a: np.ndarray, b: np.ndarray, n: int, mode: str = "table", cardinality: int = 256) -> np.ndarray:
    """Squared bound between two words of equal resolution."""
    low, high = regions(cardinality, mode)
    gap = np.maximum(0, np.maximum(low[a] - high[b], low[b] - high[a]))
    return (gap * gap).sum(axis=-1) * (n / a.shape[-1])


def real_distances(z: np.ndarray, q: np.ndarray) -> np.ndarray:
    return ((z - q) ** 2).sum(axis=1)


def real_distances_abandoning(z: np.ndarray, q: np.ndarray, limit: float, block: int = 16, order: np.ndarray | None = None) -> np.ndarray:
    """Squared distances; rows whose partial sum passes ``limit`` stop and are infinite."""
    out = np.full(len(z), np.inf)
    live, total = np.arange(len(z)), np.zeros(len(z))
    order = np.arange(z.shape[1]) if order is None else order
    for lo in range(0, z.shape[1], block):
        at = order[lo : lo + block]
        total[live] += ((z[np.ix_(live, at)] - q[at]) ** 2).sum(axis=1)
        live = live[total[live] <= limit * (1 + SLACK) + SLACK]
        if not len(live):
            return out
    out[live] = real_distances(z[live], q)
    return out


def dtw2(a: np.ndarray, b: np.ndarray, band: int, limit: float = np.inf) -> float:
    """Squared dynamic time warping within a band; infinite beyond ``limit``."""
    n = len(a)
    row = np.full(n + 1, np.inf)
    row[0] = 0.0
    for i in range(1, n + 1):
        lo, hi = max(1, i - band), min(n, i + band)
        new = np.full(n + 1, np.inf)
        cost = (a[i - 1] - b[lo - 1 : hi]) ** 2
        best = np.minimum(row[lo - 1 : hi], row[lo : hi + 1])
        last = np.inf
        for j in range(hi - lo + 1):
            last = cost[j] + min(best[j], last)
            new[lo + j] = last
        if new.min() > limit:
            return np.inf
        row = new
    return float(row[n])


def dtw2_pairs(a: np.ndarray, b: np.ndarray, band: int, limits: np.ndarray) -> np.ndarray:
    """``dtw2`` of the columns of ``a`` and ``b``, ``(points, pairs)``, side by side; infinite beyond a pair's limit."""
    n, out = len(a), np.full(a.shape[1], np.inf)
    live = np.arange(a.shape[1])
    row = np.full((n + 1, len(live)), np.inf)
    row[0] = 0.0
    for i in range(1, n + 1):
        lo, hi = max(1, i - band), min(n, i + band)
        above, least = row[lo - 1].copy(), np.full(len(live), np.inf)
        last = np.full(len(live), np.inf)
        for j in range(lo, hi + 1):
            step = a[i - 1] - b[j - 1]
            step *= step
            np.minimum(last, above, out=last)  # left, diagonal
            np.minimum(last, row[j], out=last)
            step += last
            above = row[j].copy()
            row[j] = step
            last = step
            np.minimum(least, step, out=least)
        row[lo - 1] = np.inf
        if i % 8 == 0 or i == n:
            ok = least <= limits
            if not ok.all():
                live, limits, a, b, row = live[ok], limits[ok], a[:, ok], b[:, ok], row[:, ok]
                if not len(live):
                    return out
    out[live] = row[n]
    return out


def envelope(q: np.ndarray, band: int) -> tuple[np.ndarray, np.ndarray]:
    n = len(q)
    at = [q[max(0, i - band) : i + band + 1] for i in range(n)]
    return np.array([x.min() for x in at]), np.array([x.max() for x in at])


def envelopes(z: np.ndarray, band: int) -> tuple[np.ndarray, np.ndarray]:
    """``envelope`` of every row."""
    low, high = z.copy(), z.copy()
    for d in range(1, min(band, z.shape[1] - 1) + 1):
        for edge, pick in ((low, np.minimum), (high, np.maximum)):
            edge[:, d:] = pick(edge[:, d:], z[:, :-d])
            edge[:, :-d] = pick(edge[:, :-d], z[:, d:])
    return low, high


def envelope_bounds(z: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Squared bound of the warped distance by the query's envelope."""
    gap = np.maximum(0, np.maximum(low - z, z - high))
    return (gap * gap).sum(axis=1)
