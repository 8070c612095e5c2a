"""The workloads by number, each (spark, sf_dir, **parameters) -> DataFrame. W1 to W3 are the published experiments; the others
exercise the methods on the given tables."""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import estimate, poll, sketch
from .plans import experiments
from .queries import ERRORS, FILLED, QUERIES, RETURNED, _with
from .sources.tables import table


def message_cost(spark: SparkSession, sf_dir: str, instances: int = 256) -> DataFrame:
    """W4: witnesses that reach the querier, measured on three relations, against the bound and against shipping all records."""
    parts = []
    for name, spec in (("events", ERRORS), ("orders", FILLED), ("lineitem", RETURNED)):
        df = table(spark, sf_dir, name)
        state = sketch.cells(df, _with(spec, instances=instances, mode="kernel"))
        counts = state.agg(F.count_if("side").alias("yes_witnesses"), F.count_if(~F.col("side")).alias("no_witnesses"))
        n = df.count()
        parts.append(counts.select(F.lit(name).alias("relation"), F.lit(n).alias("population"), "yes_witnesses", "no_witnesses", (instances * F.log2(F.lit(float(n)))).alias("bound_one_side")))
    return functools.reduce(DataFrame.unionByName, parts)


def estimators(spark: SparkSession, sf_dir: str, instances: tuple[int, ...] = (16, 64, 256)) -> DataFrame:
    """W5: relative error of the estimators over numbers of instances."""
    df, parts = table(spark, sf_dir, "events"), []
    truth = {r["side"]: r["n"] for r in df.select(ERRORS.side().alias("side")).groupBy("side").agg(F.count(F.lit(1)).alias("n")).collect()}
    for r in instances:
        state = sketch.cells(df, _with(ERRORS, instances=r, mode="kernel"))
        maps = sketch.bitmaps(state)
        bucketed = sketch.bitmaps(sketch.cells(df, _with(ERRORS, instances=r, mode="bucketed")))
        for name, est in (("lowest_zero", estimate.estimate(maps, r)), ("small_range", estimate.estimate(maps, r, small_range=True)), ("level_fraction", estimate.level_fraction(state, r, ERRORS.eps)), ("bucketed", estimate.estimate(bucketed, r, bucketed=True))):
            exact = F.when(F.col("side"), F.lit(truth.get(True, 0))).otherwise(F.lit(truth.get(False, 0)))
            parts.append(est.select(F.lit(r).alias("instances"), F.lit(name).alias("estimator"), "side", "estimate", (F.abs(F.col("estimate") - exact) / exact).alias("relative_error")))
    return functools.reduce(DataFrame.unionByName, parts)


def low_selectivity(spark: SparkSession, sf_dir: str, threshold: float = 0.7) -> DataFrame:
    """W7: rare answers are counted by asking the sensors directly."""
    spec = _with(ERRORS, pred="event_type = 'error' AND value > 114", instances=64)
    return poll.poll_with_direct_fallback(table(spark, sf_dir, "events"), spec, threshold)


#: Workloads that are queries already.
BY_QUERY = {
    "natural_polls": ("natural_polls",),
    "sample": ("level_sample_checks", "level_sample_items", "sample_documents"),
    "analytics": ("sample_quantiles", "sample_heavy_hitters", "sample_groupby"),
    "tuple_count": ("rung_exact", "rung_quantised_total", "rung_checks", "rung_total", "tuple_poll_verified"),
    "sums": ("sum_verified", "avg_verified", "sum_signed_parts"),
    "membership": ("bloom_membership_check", "intersection_size", "semijoin_size", "antijoin_size"),
    "attacks": ("witness_verify_forged", "witness_verify_injected", "attack_drop_psr", "attack_clear_bits", "attack_drop_items", "attack_raise_cutoff", "reservoir_biased"),
    "topologies": ("topology_root", "topology_dag_root", "poll_redundant_paths", "path_survival", "coverage_distribution", "trace_deflation", "trace_inflation"),
    "corpus": ("corpus_lines_in_benchmark", "sample_embeddings", "pages_with_tables"),
    "streaming": ("poll_windowed_hourly", "poll_sliding", "poll_session"),
}

WORKLOADS = {"benign": experiments.benign, "targeted": experiments.targeted, "safe": experiments.safe, "message_cost": message_cost, "estimators": estimators, "low_selectivity": low_selectivity}


def run(spark: SparkSession, sf_dir: str, name: str, **parameters) -> dict[str, DataFrame]:
    """The results of a workload by name."""
    if name in WORKLOADS:
        return {name: WORKLOADS[name](spark, sf_dir, **parameters)}
    return {q: QUERIES[q](spark, sf_dir) for q in BY_QUERY[name]}
