"""The template's three sketches and the workloads by name."""

import pytest
from pyspark.sql import functions as F

from veragg import workloads
from veragg.operators.template import LevelSample, SignedBloom, SignedFM, SignedSketch
from veragg.queries import ERRORS, GOOD, QUERIES, _with


def test_sketches_follow_the_template(spark, small):
    events, labels = spark.read.parquet(f"{small}/events.parquet"), spark.read.parquet(f"{small}/labels.parquet")
    cases = [(SignedFM(_with(ERRORS, instances=64, eps=0.3)), events, "event_id"), (LevelSample(ERRORS, 200, 0.1), events, "event_id"), (SignedBloom(GOOD, "doc_id", 16_384, 4), labels, "doc_id")]
    for made, df, key in cases:
        assert isinstance(made, SignedSketch)
        halves = [made.state(df.where(F.pmod(key, F.lit(2)) == i)) for i in (0, 1)]
        whole = made.state(df)
        assert sorted(map(str, made.merged(*halves).select(*whole.columns).collect())) == sorted(map(str, whole.collect()))
        assert made.complement_ok(whole, df.count()) and not made.evaluated(whole).isEmpty()


def test_message_cost_and_estimators(spark, small):
    for r in workloads.message_cost(spark, small, 64).collect():
        assert max(r["yes_witnesses"], r["no_witnesses"]) < 1.2 * r["bound_one_side"]
    error = {}
    for r in workloads.estimators(spark, small, (16, 256)).collect():
        error.setdefault((r["estimator"], r["instances"]), []).append(r["relative_error"])
    assert max(error["lowest_zero", 256]) < 0.2 and max(error["bucketed", 256]) < 0.2
    # This one rests on the few instances that have a bit at one level, an eighth of all: its error is larger.
    assert max(error["level_fraction", 256]) < 0.6


@pytest.mark.parametrize("name", ["low_selectivity", "sums"])
def test_by_name(spark, tiny, name):
    assert all(not df.isEmpty() for df in workloads.run(spark, tiny, name).values())


def test_every_name_is_a_query():
    assert all(q in QUERIES for qs in workloads.BY_QUERY.values() for q in qs)
