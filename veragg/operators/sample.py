"""Signed level samples: a hash decides which records stay, so no aggregator can choose."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import canon, h60, hash_text, text_level
from ..spec import PollSpec
from . import sketch, verify


def with_level(df: DataFrame, spec: PollSpec, salt: str = "s") -> DataFrame:
    key = canon(*spec.identity)
    return df.withColumns({"key64": h60("id", key), "level": text_level(hash_text(salt, key))})


def level_histogram(leveled: DataFrame) -> DataFrame:
    """level, n, at_least: 61 rows at most, so the running sum from the top is small wherever it runs."""
    n = leveled.groupBy("level").agg(F.count(F.lit(1)).alias("n"))
    down = Window.orderBy(F.col("level").desc()).rowsBetween(Window.unboundedPreceding, 0)
    return n.withColumn("at_least", F.sum("n").over(down))


def capacity(k: int, eps: float) -> float:
    return 2 * k * (1 + eps)


def cutoff(histogram: DataFrame, k: int, eps: float) -> DataFrame:
    """One row: the least level from which at most 2k(1 + eps) records stay. It does not depend on the order of merges."""
    over = F.col("at_least") > capacity(k, eps)
    return histogram.agg(F.coalesce(F.max(F.when(over, F.col("level"))) + 1, F.lit(0)).cast("int").alias("cutoff"))


def level_sample(df: DataFrame, k: int, eps: float, spec: PollSpec) -> tuple[int, DataFrame]:
    """The cutoff and the sampled records with key64 and level. Two passes: a histogram of levels, then a filter by a literal.
    The histogram pass reads the identity only."""
    leveled = with_level(df, spec)
    at = cutoff(level_histogram(with_level(df.select(*spec.identity), spec)), k, eps).first()["cutoff"]
    return at, leveled.where(F.col("level") >= at)


def level_sample_known(df: DataFrame, k: int, eps: float, spec: PollSpec, population: int) -> tuple[int, DataFrame]:
    """The same in one pass when the population is about known: keep what is surely enough, finish on the survivors. Should
    the guess be too high, the two-pass way runs."""
    guess = max(0, math.floor(math.log2(max(1.0, population / capacity(k, eps)))) - 2)
    kept = with_level(df, spec).where(F.col("level") >= guess)
    found = cutoff(level_histogram(kept), k, eps).first()["cutoff"]
    if found < guess or guess and kept.count() <= capacity(k, eps):
        return level_sample(df, k, eps, spec)
    return max(found, 0), kept.where(F.col("level") >= found)


def merged(parts: list[tuple[int, DataFrame]], k: int, eps: float) -> tuple[int, DataFrame]:
    """The sample of the union: records at the highest cutoff or above, raised until they fit. Repeats collapse."""
    at = max(c for c, _ in parts)
    rows = parts[0][1]
    for _, p in parts[1:]:
        rows = rows.unionByName(p)
    rows = rows.dropDuplicates(["key64"]).where(F.col("level") >= at)
    raised = cutoff(level_histogram(rows), k, eps).first()["cutoff"]
    at = max(at, raised)
    return at, rows.where(F.col("level") >= at)


def signed_items(sample: DataFrame, spec: PollSpec, fields: tuple[str, ...]) -> DataFrame:
    """Sampled records as signed witnesses: query_id, epoch, level, key64, sensor_id, record, sig."""
    rows = sample.select(F.lit(spec.query_id).alias("query_id"), F.lit(spec.epoch).alias("epoch"), "level", "key64", F.col(spec.sensor).alias("sensor_id"), F.struct(*dict.fromkeys([*spec.identity, *fields])).alias("record"))
    return sketch.sign(rows, spec)


def judged_items(items: DataFrame, registry: DataFrame, spec: PollSpec, at: int) -> DataFrame:
    """items with reason: wrong_query, unknown_sensor, wrong_level, bad_signature, below_cutoff or duplicate; null for good ones.
    Level and identity are computed anew from the record, so a copy under another name is a duplicate."""
    key = canon(*[F.col(f"record.`{c}`") for c in spec.identity])
    misplaced = [("wrong_level", text_level(hash_text("s", key)) != F.col("level"))]
    seen = verify.judge(items, registry, spec, misplaced, sided=False, more=(("below_cutoff", F.col("level") < at),)).withColumn("__key", key)
    nth = F.row_number().over(Window.partitionBy("__key", F.col("reason").isNull()).orderBy("sig"))
    repeated = F.col("reason").isNull() & (nth > 1)
    return seen.withColumn("reason", F.when(repeated, "duplicate").otherwise(F.col("reason"))).drop("__key")


def verified_sample(items: DataFrame, registry: DataFrame, spec: PollSpec, at: int, k: int, eps: float, sigma: float) -> DataFrame:
    """One row: cutoff, size, rejected, inflation_ok, size_ok, population_ok, ok of a sample that was handed over."""
    seen = judged_items(items, registry, spec, at)
    row = seen.agg(F.count_if(F.col("reason").isNull()).alias("size"), F.count_if(F.col("reason").isNotNull()).alias("rejected"))
    n = registry.where("active").count()
    least = min((1 - eps) * k, n) if at == 0 else (1 - eps) * k
    row = row.select(F.lit(at).alias("cutoff"), "size", "rejected", (F.col("rejected") == 0).alias("inflation_ok"), (F.col("size") >= least).alias("size_ok"), (2.0**at * F.col("size") >= (1 - eps * math.sqrt(sigma)) * n).alias("population_ok"))
    return row.withColumn("ok", F.col("inflation_ok") & F.col("size_ok") & F.col("population_ok"))


def sample_query(df: DataFrame, pred: str, k: int, eps: float, spec: PollSpec) -> tuple[int, DataFrame]:
    """A random sample of the records that satisfy pred, of about k of them whatever their share."""
    return level_sample(df.where(F.coalesce(F.expr(pred), F.lit(False))), k, eps, spec)


def size_check(size: int, k: int, eps: float, population: int, at: int) -> bool:
    """A sample smaller than (1 - eps) k was deflated; at cutoff 0 the whole population may be smaller."""
    return size >= (min((1 - eps) * k, population) if at == 0 else (1 - eps) * k)


def population_check(size: int, at: int, population: int, eps: float, sigma: float) -> bool:
    return 2**at * size >= (1 - eps * math.sqrt(sigma)) * population


def size_range(k: int, eps: float) -> tuple[float, float]:
    return (1 - eps) * k, capacity(k, eps)


def scale_up(at: Column | int) -> Column:
    return F.pow(F.lit(2.0), at if isinstance(at, Column) else F.lit(at))


def poll_from_sample(sample: DataFrame, at: int, pred: str) -> DataFrame:
    """yes: any poll that is asked after the sample was taken."""
    return sample.agg((F.count_if(F.coalesce(F.expr(pred), F.lit(False))) * scale_up(at)).alias("yes"), F.count(F.lit(1)).alias("size"))


def quantiles(sample: DataFrame, column: str, probs: list[float]) -> DataFrame:
    """prob, value: exact discrete quantiles of the sampled records, at most 2k(1 + eps) rows, all from one pass."""
    cells = [F.expr(f"percentile_disc({p}) WITHIN GROUP (ORDER BY `{column}`)").alias(f"p{i}") for i, p in enumerate(probs)]
    found = sample.agg(*cells)
    return found.select(F.explode(F.array(*[F.struct(F.lit(p).alias("prob"), F.col(f"p{i}").alias("value")) for i, p in enumerate(probs)])).alias("q")).select("q.prob", "q.value")


def heavy_hitters(sample: DataFrame, at: int, column: str, phi: float, population: int) -> DataFrame:
    """value, estimate of the values with a scaled frequency of at least phi of the population."""
    n = sample.groupBy(F.col(column).alias("value")).agg((F.count(F.lit(1)) * scale_up(at)).alias("estimate"))
    return n.where(F.col("estimate") >= phi * population)


def groupby(sample: DataFrame, at: int, keys: tuple[str, ...], total: str) -> DataFrame:
    """keys, n, total, mean: counts and sums scaled up."""
    return sample.groupBy(*keys).agg((F.count(F.lit(1)) * scale_up(at)).alias("n"), (F.sum(total) * scale_up(at)).alias("total"), F.avg(total).alias("mean"))
