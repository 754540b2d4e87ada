"""Pairs of a block of queries and a tile of points that may be near.

Means of segments rule out queries for a whole tile, then pairs, as one product of single precision with a margin for
its rounding; where many pairs are left, a product of all points follows. What is yielded is a superset of the pairs
within the limits, so callers take distances of double precision.
"""

from __future__ import annotations

import numpy as np

from ..functions.summarize import paa_batch

TILE = 512  # rows looked at together
GROUP = 512  # queries looked at together
_EPS = float(np.finfo(np.float32).eps)


class Sides:
    """Queries as rows, whose product with the ``columns`` of a tile is 0 or more where a squared distance is within its limit."""

    def __init__(self, x: np.ndarray) -> None:
        self.square = (x * x).sum(axis=1)
        self.most = float(self.square.max()) if len(x) else 0.0
        self.rows = np.hstack([2 * x, np.zeros((len(x), 1)), -np.ones((len(x), 1))]).astype(np.float32)

    @staticmethod
    def columns(x: np.ndarray) -> tuple[np.ndarray, float]:
        square = (x * x).sum(axis=1)
        return np.vstack([x.T, np.ones(len(x)), square]).astype(np.float32), float(square.max())

    def margin(self, most: float) -> float:
        return 4 * (self.rows.shape[1] + 2) * _EPS * (self.most + most)

    def product(self, some: np.ndarray, columns: tuple[np.ndarray, float], limits: np.ndarray | float) -> np.ndarray:
        rows = self.rows[some]
        rows[:, -2] = np.minimum(limits - self.square[some], 1e30)
        return rows @ columns[0]

    def within(self, some: np.ndarray, columns: tuple[np.ndarray, float], limits: np.ndarray) -> np.ndarray:
        return self.product(some, columns, limits + self.margin(columns[1])) >= 0


def closest(sides: Sides, means: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of every query, the row of ``means`` that is closest, and about its squared distance."""
    columns = Sides.columns(means)
    at, apart = np.zeros(len(sides.rows), int), np.zeros(len(sides.rows))
    for lo in range(0, len(at), GROUP):
        some = np.arange(lo, min(len(at), lo + GROUP))
        rough = -sides.product(some, columns, 0.0)
        at[some] = rough.argmin(axis=1)
        apart[some] = rough[np.arange(len(some)), at[some]]
    return at, apart


class Held:
    """A block of queries as a task holds it."""

    def __init__(self, z: np.ndarray, paa: np.ndarray, n: int, w: int) -> None:
        self.z, self.paa, self.n, self.w = z, paa, n, w
        self.means, self.points = Sides(paa), Sides(z)

    def tighten(self, z: np.ndarray, upto: np.ndarray, k: int) -> None:
        """Limits that are still infinite come down to the tile's k-th distance, so that its pairs needn't all be verified."""
        open_ = np.flatnonzero(np.isinf(upto))
        if not len(open_) or len(z) < k:
            return
        columns = Sides.columns(z)
        for lo in range(0, len(open_), GROUP):
            some = open_[lo : lo + GROUP]
            rough = -self.points.product(some, columns, 0.0)
            upto[some] = np.partition(rough, k - 1, axis=1)[:, k - 1] + 2 * self.points.margin(columns[1])

    def reaching(self, means: np.ndarray, upto: np.ndarray, rows: int) -> np.ndarray:
        """``(tiles, queries)``: whether a tile of so many rows of ``means`` may be near, by the ball around its middle."""
        starts = np.arange(0, len(means), rows)
        middle = np.add.reduceat(means, starts) / np.diff(np.append(starts, len(means)))[:, None]
        apart = means - middle.repeat(rows, axis=0)[: len(means)]
        radius = np.sqrt(np.maximum.reduceat((apart * apart).sum(axis=1), starts)) * (1 + 1e-9)
        columns, within = Sides.columns(middle), np.sqrt(upto / (self.n / self.w))
        out = np.empty((len(starts), len(upto)), bool)
        for lo in range(0, len(upto), GROUP):
            some = np.arange(lo, min(len(upto), lo + GROUP))
            rough = -self.means.product(some, columns, 0.0) - self.means.margin(columns[1])
            out[:, some] = (rough <= (within[some, None] + radius) ** 2).T
        return out

    def pairs(self, z: np.ndarray, upto: np.ndarray, counts: np.ndarray | None = None, among: np.ndarray | None = None):
        """Yields ``i, j``, queries (ascending) and rows of ``z`` that may be within ``upto``; ``counts`` gets the pairs whose bound is, per query. ``among``: of these queries only."""
        if not len(z):
            return
        step = self.n / self.w
        means = paa_batch(z, self.w)
        alive = among
        if alive is None:
            gap = np.maximum(0, np.maximum(means.min(axis=0) - self.paa, self.paa - means.max(axis=0)))
            alive = np.flatnonzero((gap * gap).sum(axis=1) * step <= upto)
        columns, whole = Sides.columns(means), None
        for lo in range(0, len(alive), GROUP):
            some = alive[lo : lo + GROUP]
            ok = self.means.within(some, columns, upto[some] / step)
            found = np.count_nonzero(ok)
            if not found:
                continue
            if counts is not None:
                counts[some] += ok.sum(axis=1)
            if found > ok.size >> 7:
                whole = whole or Sides.columns(z)
                ok &= self.points.within(some, whole, upto[some])
            i, j = np.divmod(np.flatnonzero(ok), ok.shape[1])
            most = max(1, (1 << 20) // self.n)
            for at in range(0, len(i), most):
                yield some[i[at : at + most]], j[at : at + most]

    def near(self, z: np.ndarray, upto: np.ndarray, counts: np.ndarray | None = None, among: np.ndarray | None = None):
        """Yields ``i, j, d2``: the same pairs with their distances, of those within ``upto`` as it is by then."""
        for i, j in self.pairs(z, upto, counts, among):
            d2 = ((z[j] - self.z[i]) ** 2).sum(axis=1)
            ok = d2 <= upto[i]
            if ok.any():
                yield i[ok], j[ok], d2[ok]
