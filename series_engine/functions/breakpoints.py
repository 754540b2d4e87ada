"""Region borders of the symbolic alphabet: exact Gaussian quantiles, and an odd cubic in their place."""

from __future__ import annotations

import math
from functools import lru_cache
from statistics import NormalDist

import numpy as np
from pyspark.sql import DataFrame, SparkSession

#: fixed values: the cubic's coefficients for 256 regions as printed; the linear one is ten times too small
PRINTED_CUBIC = (5.418e-7, 7.797e-4)

MODES = ("table", "cubic_consistent", "cubic_envelope", "cubic_raw")


@lru_cache
def breakpoints(cardinality: int = 256) -> tuple[float, ...]:
    """The ``cardinality - 1`` borders of equally likely regions of N(0, 1)."""
    normal = NormalDist()
    return tuple(normal.inv_cdf(i / cardinality) for i in range(1, cardinality))


@lru_cache
def fit_cubic(cardinality: int = 256) -> tuple[float, float]:
    """Least-squares ``a x^3 + b x`` over the centred border index x."""
    y = np.array(breakpoints(cardinality))
    x = np.arange(len(y)) - (len(y) - 1) / 2
    a, b = np.linalg.lstsq(np.stack([x**3, x], axis=1), y, rcond=None)[0]
    return float(a), float(b)


def cubic_breakpoints(cardinality: int = 256, coefficients: tuple[float, float] | None = None) -> tuple[float, ...]:
    a, b = coefficients or fit_cubic(cardinality)
    half = (cardinality - 2) / 2
    return tuple(a * (i - half) ** 3 + b * (i - half) for i in range(cardinality - 1))


def regions(cardinality: int = 256, mode: str = "table", coefficients: tuple[float, float] | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Lower and upper edge of each symbol's region for bounds of this mode; the outer ones are open.

    ``cubic_envelope`` takes the outermost of both edges, so it bounds symbols encoded with the exact table;
    ``cubic_consistent`` is exact for symbols encoded with the cubic; ``cubic_raw`` is not a bound for symbols
    encoded with the table and its answers are approximate.
    """
    exact = np.array(breakpoints(cardinality))
    cubic = np.array(cubic_breakpoints(cardinality, coefficients))
    low, high = {"table": (exact, exact), "cubic_envelope": (np.minimum(exact, cubic), np.maximum(exact, cubic))}.get(mode, (cubic, cubic))
    if mode not in MODES:
        raise ValueError(f"unknown mode {mode}")
    return np.concatenate([[-math.inf], low]), np.concatenate([high, [math.inf]])


def encoder_edges(cardinality: int, encoder: str) -> np.ndarray:
    return np.array(breakpoints(cardinality) if encoder == "table" else cubic_breakpoints(cardinality))


def error_table(spark: SparkSession, cardinality: int = 256, coefficients: tuple[float, float] | None = None) -> DataFrame:
    """``idx, exact, cubic, error`` per border."""
    rows = [(i, e, c, c - e) for i, (e, c) in enumerate(zip(breakpoints(cardinality), cubic_breakpoints(cardinality, coefficients)))]
    return spark.createDataFrame([(i, float(e), float(c), float(d)) for i, e, c, d in rows], "idx int, exact double, cubic double, error double")
