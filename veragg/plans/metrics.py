"""Measures over runs of an experiment and over states."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _rate(condition: Column) -> Column:
    return F.avg(condition.cast("double"))


def rates(runs: DataFrame, by: tuple[str, ...] = ("selectivity", "coverage", "epsilon")) -> DataFrame:
    """alarm, out of bounds, false positive (alarm in bounds) and false negative (no alarm out of bounds) rates, the mean
    selectivity that the querier sees, and the mean deflation bias (Y - estimate) / N. runs: y_hat, y_true, n, alarm,
    in_bounds and by."""
    alarm, good = F.col("alarm"), F.col("in_bounds")
    return runs.groupBy(*by).agg(
        F.count(F.lit(1)).alias("runs"), _rate(alarm).alias("alarm_rate"), _rate(~good).alias("oob_rate"), _rate(alarm & good).alias("false_positive_rate"), _rate(~alarm & ~good).alias("false_negative_rate"),
        F.avg(F.col("y_hat") / F.col("n")).alias("mean_selectivity"), F.avg((F.col("y_true") - F.col("y_hat")) / F.col("n")).alias("deflation_bias"),
    )


def detection_curve(runs: DataFrame, size: str) -> DataFrame:
    """How often an attack of a size is detected."""
    return runs.groupBy(size).agg(_rate(F.col("alarm")).alias("detected"), F.count(F.lit(1)).alias("runs"))


def witness_count(witnesses: DataFrame) -> DataFrame:
    return witnesses.groupBy("side").agg(F.count(F.lit(1)).alias("witnesses"))


def state_bytes(population: int, instances: int, k: int, eps: float, record_bytes: int = 64) -> dict[str, float]:
    """Bytes of the partial states: unary bitmap, FM bitmaps with and without witnesses, level sample."""
    import math

    fm = instances * 8
    return {"unary": population / 8, "fm": fm, "signed_fm": fm + instances * math.log2(max(2, population)) * record_bytes, "sample": 2 * k * (1 + eps) * record_bytes}


def rank_error(data: DataFrame, column: str, answers: DataFrame) -> DataFrame:
    """prob, value, rank_error: how far each answered quantile's rank is from what was asked, as a share of all records.
    answers (prob, value) are few."""
    a = F.broadcast(answers.select("prob", F.col("value").alias("answer")))
    below = data.select(F.col(column).alias("__x")).join(a, F.col("__x") <= F.col("answer")).groupBy("prob", "answer").agg(F.count(F.lit(1)).alias("below"))
    n = data.count()
    return below.select("prob", F.col("answer").alias("value"), F.abs(F.col("below") / F.lit(float(n)) - F.col("prob")).alias("rank_error"))


def hitter_scores(found: DataFrame, truth: DataFrame, phi: float, eps: float, population: int) -> DataFrame:
    """precision at (phi - eps) and recall at (phi + eps) of found values; truth: value, n."""
    t = truth.select(F.col("value").alias("v"), "n")
    both = t.join(found.select("value").distinct().withColumn("hit", F.lit(1)), F.col("v").eqNullSafe(F.col("value")), "left")
    hit = F.col("hit").isNotNull()
    sure, fair = F.col("n") >= (phi + eps) * population, F.col("n") >= (phi - eps) * population
    ratio = lambda a, b: F.coalesce(F.count_if(a) / F.nullif(F.count_if(b), F.lit(0)), F.lit(1.0))
    return both.agg(ratio(hit & fair, hit).alias("precision"), ratio(hit & sure, sure).alias("recall"))


def run_stats(name: str, action) -> dict:
    """Wall seconds of an action."""
    import time

    start = time.time()
    value = action()
    return {"name": name, "seconds": time.time() - start, "value": value}
