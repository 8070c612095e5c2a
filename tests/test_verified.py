"""What the judge of signed states rejects, in every state and scheme, and what tolerances and other paths do."""

import math

import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from veragg import queries
from veragg.functions.signing import registry, revoke
from veragg.operators import baselines, estimate, ladder, membership, poll, sample, sketch, verify
from veragg.plans import adversary
from veragg.queries import ERRORS, FILLED, GOOD, _with
from veragg.spec import PollSpec, bounds_rung, confidence_rung


def reasons(df):
    return {r["reason"]: r["count"] for r in df.groupBy("reason").count().collect() if r["reason"]}


def test_specs_are_checked():
    with pytest.raises(ValueError):
        PollSpec("q", "sensor", ("record",), "true")
    for bad in ({"family": "sha"}, {"mode": "fast"}, {"exemplar": "best"}, {"scheme": "none"}):
        with pytest.raises(ValueError):
            _with(ERRORS, **bad)


@pytest.mark.parametrize("mode", ["exploded", "bucketed", "kernel"])
def test_public_keys_in_every_mode(spark, tiny, mode):
    e = spark.read.parquet(f"{tiny}/events.parquet")
    spec = _with(ERRORS, scheme="ed25519", mode=mode, instances=4)
    row = poll.verified_poll(e, spec).first()
    assert row["rejected"] == 0 and row["inflation_ok"]
    state = sketch.cells(e, spec)
    w = sketch.sign(sketch.attach(state, e, spec), spec)
    for kind, reason in (("signature", "bad_signature"), ("sensor", "unknown_sensor"), ("level", "wrong_level"), ("side", "wrong_side"), ("query", "wrong_query")):
        found = reasons(verify.judged(adversary.forge(w, kind, F.lit(True)), registry(e, "event_id"), spec))
        assert set(found) <= {reason, "wrong_level"} and found[reason] > 0


def test_a_revoked_sensor_is_not_heard(spark, tiny):
    e = spark.read.parquet(f"{tiny}/events.parquet")
    w = sketch.sign(sketch.attach(sketch.cells(e, ERRORS), e, ERRORS), ERRORS)
    some = w.first()["sensor_id"]
    bad = verify.judged(w, revoke(registry(e, "event_id"), [some]), ERRORS).where("reason IS NOT NULL")
    assert {(r["sensor_id"], r["reason"]) for r in bad.collect()} == {(some, "unknown_sensor")}


def test_a_witness_of_another_group_is_rejected(spark, tiny):
    o = spark.read.parquet(f"{tiny}/orders.parquet")
    by = ("o_orderpriority",)
    state = sketch.cells(o, FILLED, by)
    w = sketch.sign(sketch.attach(state, o, FILLED, by, ("o_orderkey", "o_orderpriority", "o_orderstatus")), FILLED)
    moved = w.withColumn("o_orderpriority", F.lit("1-URGENT"))
    found = reasons(verify.judged(moved, registry(o, "o_orderkey"), FILLED, by))
    assert set(found) == {"wrong_group"}
    out = {r["o_orderpriority"]: r for r in poll.verified_poll_by(o, FILLED, by, given=moved).collect()}
    assert all(not r["inflation_ok"] for r in out.values())


def test_a_group_that_vanishes_fails_its_check(spark, tiny):
    o = spark.read.parquet(f"{tiny}/orders.parquet")
    reg = poll.group_registry(o, FILLED, ("o_orderpriority",))
    out = {r["o_orderpriority"]: r["deflation_ok"] for r in poll.verified_poll_by(o.where("o_orderpriority <> '1-URGENT'"), FILLED, ("o_orderpriority",), reg).collect()}
    assert not out.pop("1-URGENT") and out and sum(out.values()) >= len(out) - 1


def test_samples_count_each_record_once(spark, small):
    e = spark.read.parquet(f"{small}/events.parquet")
    at, s = sample.level_sample(e, 200, 0.1, ERRORS)
    items = sample.signed_items(s, ERRORS, ("event_type",))
    n, reg = items.count(), registry(e, "event_id")
    copies = items.unionByName(items.withColumn("key64", -F.col("key64")))
    assert reasons(sample.judged_items(copies, reg, ERRORS, at)) == {"duplicate": n}
    row = sample.verified_sample(copies, reg, ERRORS, at, 200, 0.1, 0.2).first()
    assert row["size"] == n and not row["ok"]
    # A forged copy does not push out the good one.
    forged = items.unionByName(items.withColumn("sig", F.lit("0")))
    assert reasons(sample.judged_items(forged, reg, ERRORS, at)) == {"bad_signature": n}


def test_filters_of_any_size_answer_alike(spark, tiny, monkeypatch):
    labels = spark.read.parquet(f"{tiny}/labels.parquet")
    state = membership.bloom_bits(labels, "doc_id", GOOD.side(), 4096, 4)
    ids = labels.select("doc_id").unionByName(spark.range(10**6, 10**6 + 3000).select(F.col("id").alias("doc_id")))
    small = sorted(map(tuple, membership.hits(ids, "doc_id", state, 4096, 4).collect()))
    monkeypatch.setattr(membership, "FILTER_BYTES", 0)
    assert sorted(map(tuple, membership.hits(ids, "doc_id", state, 4096, 4).collect())) == small and any(r[1] for r in small)
    assert membership.hits(ids, "doc_id", state.where("false"), 4096, 4).where("in_yes OR in_no").isEmpty()


def test_joins_see_suppressed_filters(spark, tiny):
    r = queries.QUERIES["join_filter_suppressed"](spark, tiny).first()
    assert r["filter_rejected"] > 0 and r["filter_lost"] > 0 and not r["ok"]


@pytest.mark.parametrize("mode", ["exploded", "bucketed"])
def test_ladders_with_many_instances_are_close_and_pass(spark, small, mode):
    lines = spark.read.parquet(f"{small}/lineitem.parquet")
    spec = ladder.LadderSpec("l", "l_suppkey", (("count", "1"), ("sum", "cast(l_quantity AS bigint)")), 0.25, 0.3, 256 if mode == "exploded" else 64, mode=mode)
    rungs, totals = ladder.verified_totals(lines, spec)
    exact = lines.agg(F.count("*").alias("count"), F.sum(F.col("l_quantity").cast("bigint")).alias("sum")).first()
    for r in totals.collect():
        assert r["rejected"] == 0 and 0.6 < r["total_hat"] / exact[r["ladder"]] < 1.3 and r["low"] <= exact[r["ladder"]]
    assert rungs.where("rejected > 0").isEmpty()


def test_a_suppressed_rung_fails_sum_and_average(spark, small, monkeypatch):
    lines = spark.read.parquet(f"{small}/lineitem.parquet")
    spec = ladder.LadderSpec("l", "l_suppkey", (("sum", "cast(l_quantity AS bigint)"),), 0.5, 0.3, 64)
    assert ladder.verified_sum(lines, spec).first()["ok"]
    honest = ladder.rung_cells
    monkeypatch.setattr(ladder, "rung_cells", lambda *x: honest(*x).where("NOT (poll = 3 AND side)"))
    assert not ladder.verified_sum(lines, spec).first()["ok"]
    assert not ladder.verified_avg(lines, spec, "cast(l_quantity AS bigint)").first()["ok"]


def test_ladder_tolerances_invert():
    for eps, theta, total, n in ((0.05, 0.1, 5e4, 1e4), (0.1, 0.25, 6e4, 1.5e4), (0.15, 0.5, 1e6, 10.0)):
        for hat in bounds_rung(total, n, eps, theta):
            low, high = confidence_rung(max(hat, 0), n, eps, theta)
            assert low <= total * (1 + 1e-9) and (hat < 0 or high >= total * (1 - 1e-9))
    assert confidence_rung(10, 5, 0.5, 0.5)[1] == math.inf


def test_unary_answers_are_verified(spark, tiny):
    e = spark.read.parquet(f"{tiny}/events.parquet")
    reg = registry(e, "event_id")
    bits = e.select(ERRORS.side().alias("side"), F.col("event_id").alias("sensor_id"))
    given = poll.signed_unary(e, ERRORS)
    assert poll.verify_unary(bits, given, reg, ERRORS).isEmpty()
    assert set(reasons(poll.verify_unary(bits.where("NOT side"), given, reg, ERRORS))) == {"unset_bit"}
    assert set(reasons(poll.verify_unary(bits, adversary.forge(given, "side", F.lit(True)), reg, ERRORS))) == {"wrong_side", "missing_witness"}


def test_population_ranges(spark, tiny):
    e = spark.read.parquet(f"{tiny}/events.parquet")
    n = e.count()
    exact, wide = poll.verified_poll(e, ERRORS).first(), poll.verified_poll(e, ERRORS, population=(n * 0.8, n * 1.2)).first()
    assert wide["high"] == pytest.approx(exact["high"] + 0.2 * n) and wide["deflation_ok"] >= exact["deflation_ok"]


@settings(max_examples=12, deadline=None, suppress_health_check=[HealthCheck.function_scoped_fixture])
@given(values=st.lists(st.one_of(st.floats(-1e6, 1e6), st.sampled_from([0.0, 1.0, 1e-300, 5e5])), min_size=1, max_size=60), probs=st.lists(st.floats(0, 1), min_size=1, max_size=3))
def test_quantiles_without_a_buffer(spark, values, probs):
    import numpy as np

    df = spark.createDataFrame([(v,) for v in values] + [(None,)], "v double")
    assert baselines.exact_quantiles(df, "v", probs, bins=4) == pytest.approx(np.quantile(values, probs).tolist(), rel=1e-9, abs=1e-9)


def test_kernel_groups_are_flushed(spark, small, monkeypatch):
    o = spark.read.parquet(f"{small}/orders.parquet").withColumn("g", F.when(F.col("o_orderkey") % 40 > 0, F.col("o_orderkey") % 40))
    spec = _with(FILLED, mode="kernel", instances=8)
    maps = lambda: sorted(map(str, sketch.bitmaps(sketch.cells(o, spec, ("g", "o_orderpriority")), ("g", "o_orderpriority")).collect()))
    whole = maps()
    monkeypatch.setattr(sketch, "KERNEL_TABLES", 8)
    assert maps() == whole and len(whole) > 1000


def test_aggregates_over_a_tree(spark, small):
    import pickle

    e = spark.read.parquet(f"{small}/events.parquet")
    made = baselines.PartialAggregate(lambda c: (float(c["value"].sum()), len(c["value"])), lambda a, b: (a[0] + b[0], a[1] + b[1]), lambda s: s[0] / s[1])
    leaf = F.col("event_id") % 8 + 7
    states = {r["node"]: pickle.loads(r["state"]) for r in made.run_over(e.repartition(5), ["value"], leaf, 2, 1).collect()}
    assert set(states) == {3, 4, 5, 6} and sum(s[1] for s in states.values()) == e.count()
    root = made.run_over(e.repartition(5), ["value"], leaf, 2, 3).collect()
    assert [r["node"] for r in root] == [0] and made.evaluated(pickle.loads(root[0]["state"])) == pytest.approx(e.agg(F.avg("value")).first()[0])


def test_forests_of_estimates_agree(spark, small):
    """Grouped estimates with and without verification are the same numbers."""
    o = spark.read.parquet(f"{small}/orders.parquet")
    plain = {r["o_orderpriority"]: r["y_hat"] for r in poll.poll_by(o, FILLED, ("o_orderpriority",)).collect()}
    checked = {r["o_orderpriority"]: r["y_hat"] for r in poll.verified_poll_by(o, FILLED, ("o_orderpriority",)).collect()}
    assert plain == pytest.approx(checked)
    assert estimate.relative_error(plain["5-LOW"], o.where("o_orderpriority = '5-LOW' AND o_orderstatus = 'F'").count()) < 1
