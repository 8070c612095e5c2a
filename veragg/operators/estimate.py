"""Counts from FM bitmaps."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import lowest_zero

#: Fixed value: the published correction of the lowest-zero estimator.
PHI = 0.77351


def lowest_zero_estimate(sum_r: Column, r: int, small_range: bool = False, bucketed: bool = False) -> Column:
    """From the sum of lowest zeros over r instances. Instances without a row have lowest zero 0. small_range: the published
    correction, 0 for an empty set. bucketed: each record went to one instance of r."""
    mean = sum_r / F.lit(float(r))
    raw = F.pow(F.lit(2.0), mean) - (F.pow(F.lit(2.0), -1.75 * mean) if small_range else F.lit(0.0))
    return raw / F.lit(PHI) * (float(r) if bucketed else 1.0)


def estimate(maps: DataFrame, r: int, by: tuple[str, ...] = ("side",), small_range: bool = False, bucketed: bool = False) -> DataFrame:
    """by, sum_r, estimate. A sketch without a set bit has no rows here: its estimate is 0."""
    sums = maps.groupBy(*by).agg(F.sum(lowest_zero(F.col("bitmap"))).cast("long").alias("sum_r"))
    return sums.withColumn("estimate", lowest_zero_estimate(F.col("sum_r"), r, small_range, bucketed))


def level_fraction(state: DataFrame, r: int, eps: float, by: tuple[str, ...] = ("side",)) -> DataFrame:
    """The other estimator: at the lowest level whose share f of set instances is at most (1 + eps) / 8, the count is
    ln(1 - f) / ln(1 - 2^-(level + 1))."""
    shares = state.groupBy(*by, "level").agg((F.count(F.lit(1)) / F.lit(float(r))).alias("f"))
    # A level above the highest set one has share 0, which would estimate 0; the highest set level counts before that.
    fit = shares.where(F.col("f") <= (1 + eps) / 8)
    top = shares.groupBy(*by).agg(F.max("level").alias("top"), F.max_by("f", "level").alias("top_f"))
    low = fit.groupBy(*by).agg(F.min("level").alias("low"), F.min_by("f", "level").alias("low_f"))
    both = top.join(low, list(by), "left")
    lev, f = F.coalesce("low", "top"), F.least(F.coalesce("low_f", "top_f"), F.lit(1.0 - 1.0 / (2 * r)))
    n = F.ln(1 - f) / F.ln(1 - F.pow(F.lit(2.0), -(lev + 1)))
    return both.select(*by, lev.alias("level"), f.alias("f"), n.alias("estimate"))


def plain_estimate(bitmaps: list[int], r: int, small_range: bool = False) -> float:
    """The same on the driver, for states of r numbers."""
    if not any(bitmaps):
        return 0.0
    mean = sum(((~b & (b + 1)) - 1).bit_count() for b in bitmaps) / r
    return (2**mean - (2 ** (-1.75 * mean) if small_range else 0)) / PHI


def relative_error(estimate: float, truth: float) -> float:
    return abs(estimate - truth) / truth if truth else math.inf if estimate else 0.0
