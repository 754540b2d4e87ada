"""Joins that Spark has no operator for, as compositions of those it has; and broadcasts of a checked size."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def small(df: DataFrame, most: int = 100_000) -> DataFrame:
    """``df`` marked for broadcast if it has at most ``most`` rows, else left to the optimizer."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def interval_join(points: DataFrame, intervals: DataFrame, at: str, lo: str, hi: str, bin_width: int) -> DataFrame:
    """Rows of ``points`` with the rows of ``intervals`` whose ``[lo, hi)`` holds ``at``: an equi-join on bins.

    An interval stands in each bin that it overlaps, a point in one, so no pair is found twice. ``bin_width``
    should be about an interval's length; very long intervals cost a row per bin.
    """
    binned = intervals.where(F.col(lo) < F.col(hi)).withColumn("_bin", F.explode(F.sequence(F.floor(F.col(lo) / bin_width), F.floor((F.col(hi) - 1) / bin_width))))
    own = points.withColumn("_bin", F.floor(F.col(at) / bin_width))
    return own.join(binned, "_bin").where((F.col(at) >= F.col(lo)) & (F.col(at) < F.col(hi))).drop("_bin")


def asof_join(left: DataFrame, right: DataFrame, key: str, at: str, value: str, found: str) -> DataFrame:
    """``left`` with ``found``: the ``value`` of the last row of ``right`` of the same ``key`` that isn't later; null without one.

    Both sides go through one shuffle by key as one table, and a running last value takes the place of a join. Of
    rows at one instant those of ``right`` count as earlier; of several of them the greatest value.
    """
    columns = left.columns
    a = left.withColumn("_left", F.lit(1)).withColumn(found, F.lit(None).cast(right.schema[value].dataType))
    b = right.select(F.col(key), F.col(at), F.col(value).alias(found)).withColumn("_left", F.lit(0))
    w = Window.partitionBy(key).orderBy(at, "_left", found).rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b, allowMissingColumns=True).withColumn(found, F.last(found, ignorenulls=True).over(w))
    return both.where("_left = 1").select(*columns, found)
