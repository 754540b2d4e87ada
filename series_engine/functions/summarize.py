"""Column expressions and batch kernels for normalising and summarising series."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .breakpoints import encoder_edges


def let(value: Column, body) -> Column:
    """``body`` of a value that is computed once, however often the body names it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _sum(values: Column) -> Column:
    return F.aggregate(values, F.lit(0.0), lambda s, x: s + x)


def znormalize(values: Column) -> Column:
    """Mean 0 and population deviation 1, by two passes; a constant series becomes zeros, null stays null."""
    scaled = lambda c: let(F.sqrt(_sum(F.transform(c, lambda x: x * x)) / F.size(c)), lambda sd: F.transform(c, lambda x: F.when(sd > 1e-12, x / sd).otherwise(0.0)))
    centred = lambda v: let(_sum(v) / F.size(v), lambda mean: let(F.transform(v, lambda x: x - mean), scaled))
    return F.when(values.isNotNull() & (F.size(values) > 0), let(values.cast("array<double>"), centred)).otherwise(values.cast("array<double>"))


def paa(values: Column, n: int, w: int) -> Column:
    """Segment means of equally long segments."""
    if n % w:
        raise ValueError(f"{n} points don't divide in {w} segments; use paa_weighted")
    step = n // w
    return let(values, lambda v: F.transform(F.sequence(F.lit(0), F.lit(w - 1)), lambda i: _sum(F.slice(v, i * step + 1, F.lit(step))) / step))


def segment_weights(n: int, w: int) -> np.ndarray:
    """Share of each point in each segment, ``(w, n)``; border points of ragged segments are shared out."""
    edges = np.linspace(0, n, w + 1)
    at = np.arange(n)
    return np.clip(np.minimum(at + 1, edges[1:, None]) - np.maximum(at, edges[:-1, None]), 0, 1)


def paa_weighted(values: Column, n: int, w: int) -> Column:
    """Segment means where ``n`` needn't be a multiple of ``w``."""
    weights = F.array(*[F.array(*[F.lit(float(x)) for x in row]) for row in segment_weights(n, w)])
    return let(values, lambda v: F.transform(weights, lambda row: _sum(F.zip_with(row, v, lambda a, x: a * x)) / float(n / w)))


def symbol(mean: Column, cardinality: int = 256, encoder: str = "table") -> Column:
    """Number of borders that are not above the mean: a binary search over constant borders, unrolled per bit."""
    edges = [float(e) for e in encoder_edges(cardinality, encoder)]
    table, out, step = F.array(*map(F.lit, edges)), F.lit(0), cardinality // 2
    while step:
        out = out + F.when(mean >= F.get(table, out + step - 1), step).otherwise(0)
        step //= 2
    return out


def symbols(means: Column, cardinality: int = 256, encoder: str = "table") -> Column:
    edges = F.array(*[F.lit(float(e)) for e in encoder_edges(cardinality, encoder)])
    return F.transform(means, lambda m: F.size(F.filter(edges, lambda e: e <= m)).cast("int"))


def coarsen(word: Column, bits: int, full: int = 8) -> Column:
    return F.transform(word, lambda s: F.shiftright(s, full - bits))


def root_word(word: Column, full: int = 8) -> Column:
    """Top bit of each symbol, first segment highest."""
    return F.aggregate(word, F.lit(0), lambda acc, s: F.shiftleft(acc, 1).bitwiseOR(F.shiftright(s, full - 1)))


def pack_word(word: Column) -> Column:
    return F.unhex(F.array_join(F.transform(word, lambda s: F.lpad(F.hex(s.cast("long")), 2, "0")), ""))


def unpack_word(packed: Column, w: int) -> Column:
    return F.transform(F.sequence(F.lit(0), F.lit(w - 1)), lambda i: F.conv(F.substring(F.hex(packed), i * 2 + 1, F.lit(2)), 16, 10).cast("int"))


def z_batch(x: np.ndarray) -> np.ndarray:
    c = x - x.mean(axis=1, keepdims=True)
    sd = np.sqrt((c * c).mean(axis=1, keepdims=True))
    return np.where(sd > 1e-12, c / np.where(sd > 1e-12, sd, 1), 0.0)


def paa_batch(z: np.ndarray, w: int) -> np.ndarray:
    n = z.shape[1]
    if n % w == 0:
        return z.reshape(len(z), w, n // w).mean(axis=2)
    return z @ segment_weights(n, w).T / (n / w)


def matrix(column, n: int) -> np.ndarray:
    """Array column of a batch as a matrix of doubles; series that are null, hold nulls or have another length are refused."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    flat = column.flatten()
    if column.null_count or flat.null_count or (np.diff(column.offsets.to_numpy()) != n).any():
        raise ValueError(f"a series is null, holds a null or has not {n} points; see clean()")
    return flat.to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, n)


def summaries(series: DataFrame, n: int, w: int, cardinality: int = 256, encoder: str = "table", normalise: bool = True) -> DataFrame:
    """``series(series_id, values)`` -> ``series_id, z, symbols(binary of w bytes), root_word``: one narrow stage."""
    edges = encoder_edges(cardinality, encoder)
    shift = cardinality.bit_length() - 2
    fields = pa.schema([("series_id", pa.int64()), ("z", pa.list_(pa.float64())), ("word", pa.binary()), ("root_word", pa.int64())])

    def kernel(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            x = matrix(batch.column("values"), n)
            if not np.isfinite(x).all():
                raise ValueError("a point is not finite; see clean()")
            z = z_batch(x) if normalise else x
            s = np.searchsorted(edges, paa_batch(z, w), side="right").astype(np.uint8)
            root = np.zeros(len(s), np.int64)
            for k in range(w):
                root = root << 1 | (s[:, k] >> shift)
            offsets = pa.array(np.arange(len(z) + 1, dtype=np.int32) * n)
            yield pa.record_batch([batch.column("series_id"), pa.ListArray.from_arrays(offsets, pa.array(z.ravel())), pa.array([r.tobytes() for r in s], pa.binary()), pa.array(root)], schema=fields)

    return series.select("series_id", "values").mapInArrow(kernel, "series_id long, z array<double>, word binary, root_word long")
