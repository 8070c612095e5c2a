"""Closed forms, golden values, algebra, soundness and accuracy of the verifiable aggregates."""

import hashlib
import hmac as std_hmac
import math
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from veragg import spec as tol
from veragg.functions import ed25519, hashing, signing
from veragg.functions import sql as sql_functions
from veragg.operators import baselines, estimate, ladder, membership, poll, sample, sketch, verify
from veragg.plans import adversary, experiments, forensics, metrics, topology
from veragg.queries import ERRORS, RETURNED, _with
from veragg.spec import PollSpec


@pytest.fixture(scope="module")
def events(spark, small):
    return spark.read.parquet(f"{small}/events.parquet").cache()


# Closed forms and golden values


def test_closed_forms():
    assert round(tol.message_budget(256, 10**5, ceil=False)["one_side"]) == 4252 and tol.message_budget(256, 10**5)["one_side"] == 4352
    assert round(tol.break_even(256), 1) == 2950.9 and tol.break_even(256, ceil=True) == 3073
    assert math.isclose(tol.bounds_poll(0.7, 1.0, 0.25)[0], 0.375)
    assert math.isclose(tol.relative_tolerance(0.1, 0.5), 0.3) and tol.instances_for(0.15, 0.2) == math.ceil(math.log2(10) / 0.0225)
    low, high = tol.bounds_sample(100, 0.1, 0.25)
    assert math.isclose(low, 50) and math.isclose(high, 110)
    assert tol.complement_check(50, 40, (95, 105), 0.05) is False and tol.complement_check(55, 40, (95, 105), 0.05)
    assert tol.confidence_interval(110, 0, (90, 120), 0.1) == (pytest.approx(100), 120)
    assert ladder.interval_ratio((8, 12), (2, 4)) == (2, 6) and tol.sample_target(0.1, 0.05) > tol.sample_target(0.2, 0.05)
    assert tol.volume_ratio(256, 10**6) > 10 * tol.volume_ratio(256, 10**4) and tol.rung_instances(0.2, 0.1, 0.5, 1e5) > 0
    assert tol.compare_space(0.15, 0.2, 0.2, 10**5)["poll_witnesses"] > 0


def test_golden_hashes(spark):
    assert int(hashlib.md5(b"0:0").hexdigest()[:15], 16) == 282251179355755029
    rows = spark.range(10).select(*[hashing.level(hashing.h60(j, F.col("id").cast("string"))).alias(f"l{j}") for j in (0, 1)]).collect()
    assert [r["l0"] for r in rows] == [0, 0, 0, 0, 3, 0, 0, 2, 0, 0] and [r["l1"] for r in rows] == [0, 0, 5, 3, 2, 4, 3, 0, 0, 0]
    got = spark.range(1).select(hashing.lowest_zero(F.lit(13)).alias("a"), hashing.lowest_zero(F.lit(61)).alias("b"), hashing.level(F.lit(0).cast("long")).alias("c")).first()
    assert tuple(got) == (1, 1, 59)
    both = spark.range(3000).select(hashing.level(hashing.h60(2, F.col("id").cast("string"))).alias("a"), hashing.text_level(hashing.hash_text(2, F.col("id").cast("string"))).alias("b"))
    assert both.where("a <> b").isEmpty() and spark.range(1).select(hashing.text_level(F.lit("0" * 15)).alias("t")).first()["t"] == 59


def test_hmac_equals_the_standard_library(spark):
    reg = signing.registry(spark.range(3), "id")
    rows = reg.select("sensor_id", signing.signature(F.col("key"), F.lit("q1|7|abc")).alias("h")).collect()
    pads = signing.with_pads(reg.select("sensor_id"), "veragg").select(signing.hmac(F.col("ipad"), F.col("opad"), F.lit("q1|7|abc")).alias("h")).collect()
    assert {r["h"] for r in pads} == {r["h"] for r in rows}
    for r in rows:
        key = bytes.fromhex(hashlib.sha256(f"veragg:{r['sensor_id']}".encode()).hexdigest())
        assert r["h"] == std_hmac.new(key, b"q1|7|abc", hashlib.sha256).hexdigest()
    golden = spark.range(1).select(signing.hmac(signing._pad(F.lit(bytes(range(32)).hex()), 0x36), signing._pad(F.lit(bytes(range(32)).hex()), 0x5C), F.lit("q1|7|abc")).alias("h")).first()["h"]
    assert golden == "15cc52bddf14495fe99628ad1bb2a8f1dade99b23b5d00c43792cb7a2339e944"


def test_ed25519_known_answer():
    # The first test vector of the published standard.
    key = bytes.fromhex("9d61b19deffd5a60ba844af492ec2cc44449c5697b326919703bac031cae7f60")
    public = bytes.fromhex("d75a980182b10ab7d54bfed3c964073a0ee172f3daa62325af021a68f707511a")
    assert ed25519.public_key(key) == public
    sig = ed25519.sign(key, b"")
    assert sig.hex().startswith("e5564300c360ac729086e2cc806e828a84877f1eb8e5d974d873e06522490155")
    assert ed25519.verify(public, b"", sig) and not ed25519.verify(public, b"x", sig) and not ed25519.verify(public, b"", sig[:-1] + b"\x01")


# Algebra


@given(st.lists(st.integers(0, 2**40), min_size=0, max_size=60), st.lists(st.integers(0, 2**40), max_size=60))
@settings(max_examples=40, deadline=None)
def test_merge_is_a_union(a, b):
    def table(keys):
        t = np.full((8, 60), np.iinfo(np.int64).max)
        if keys:
            sketch.fold_levels(np.array(keys, np.int64), t)
        return t

    both = np.minimum(table(a), table(b))
    assert (both == table(a + b)).all() and (both == np.minimum(table(b), table(a))).all() and (np.minimum(both, table(a)) == both).all()


def test_any_split_of_a_sample_gives_one_cutoff(spark, events):
    whole = sorted(r["event_id"] for r in sample.level_sample(events, 100, 0.1, ERRORS)[1].select("event_id").collect())
    for n in (2, 5):
        parts = [sample.level_sample(events.where(F.pmod(F.xxhash64("event_id"), F.lit(n)) == i), 100, 0.1, ERRORS) for i in range(n)]
        random.Random(n).shuffle(parts)
        assert sorted(r["event_id"] for r in sample.merged(parts + parts[:1], 100, 0.1)[1].select("event_id").collect()) == whole


def test_all_ways_to_a_sketch_agree(spark, events):
    flat = {tuple(r) for r in sketch.bitmaps(sketch.cells(events, ERRORS)).collect()}
    doubled = sketch.bitmaps(sketch.cells(events.union(events), ERRORS))
    assert {tuple(r) for r in doubled.collect()} == flat
    kernel = _with(ERRORS, mode="kernel", instances=32)
    a = sketch.cells(events, kernel)
    parts = sketch.merge(*[sketch.cells(events.where(F.pmod("event_id", F.lit(3)) == i), kernel) for i in range(3)])
    assert {tuple(r) for r in a.collect()} == {tuple(r) for r in parts.collect()}
    for policy in ("random", "first"):
        s = _with(ERRORS, exemplar=policy)
        w = sketch.sign(sketch.attach(sketch.cells(events, s), events, s), s)
        assert verify.witnesses(sketch.bitmaps(sketch.cells(events, s)), w, signing.registry(events, "event_id"), s).isEmpty()


def test_two_passes_and_trees_give_the_same_bits(spark, events):
    flat = {tuple(r) for r in sketch.bitmaps(sketch.cells(events, ERRORS)).collect()}
    maps, state = sketch.two_pass_cells(events, ERRORS)
    assert {tuple(r) for r in maps.collect()} == flat == {tuple(r) for r in sketch.bitmaps(state).collect()}
    given_ = sketch.sign(sketch.attach(state, events, ERRORS), ERRORS)
    assert verify.witnesses(maps, given_, signing.registry(events, "event_id"), ERRORS).isEmpty()
    few = events.where("event_id < 40")
    thin, cells = sketch.two_pass_cells(few, ERRORS, slice_bits=10)
    assert {tuple(r) for r in sketch.bitmaps(cells).collect()} == {tuple(r) for r in thin.collect()}
    parts = sketch.cells(events.withColumn("part", F.pmod("event_id", F.lit(200))), ERRORS, ("part",))
    assert {tuple(r) for r in sketch.tree_merge(parts, 16).collect()} == {tuple(r) for r in sketch.cells(events, ERRORS).collect()}


# Soundness


@pytest.mark.parametrize("kind,reason", [("signature", "bad_signature"), ("sensor", "unknown_sensor"), ("level", "wrong_level"), ("query", "wrong_query"), ("side", "wrong_side")])
def test_forged_witnesses_are_named(spark, events, kind, reason):
    state = sketch.cells(events, ERRORS)
    given_ = sketch.sign(sketch.attach(state, events, ERRORS), ERRORS)
    report = verify.witnesses(sketch.bitmaps(state), adversary.forge(given_, kind, (F.col("instance") == 3) & (F.col("level") == 0)), signing.registry(events, "event_id"), ERRORS)
    assert {r["reason"] for r in report.collect()} >= {reason, "missing_witness"}


def test_revoked_sensors_and_injected_bits(spark, events):
    state = sketch.cells(events, ERRORS)
    w = sketch.sign(sketch.attach(state, events, ERRORS), ERRORS)
    ids = [r["sensor_id"] for r in w.select("sensor_id").distinct().limit(3).collect()]
    reg = signing.registry(events, "event_id")
    assert "unknown_sensor" in {r["reason"] for r in verify.witnesses(sketch.bitmaps(state), w, signing.revoke(reg, ids), ERRORS).collect()}
    maps = adversary.inject_bits(sketch.bitmaps(state), 25)
    got = poll.verified_poll(events, ERRORS, maps=maps, given=w).first()
    assert not got["inflation_ok"]
    honest = poll.verified_poll(events, ERRORS, maps=sketch.bitmaps(state), given=w.union(w)).first()
    assert honest["inflation_ok"] and honest["deflation_ok"] and honest["rejected"] == 0
    assert poll.verified_poll(events, ERRORS, check_complement=False).first()["deflation_ok"] is None


@pytest.mark.parametrize("mode", ["bucketed", "kernel"])
def test_other_modes_are_verified_too(spark, events, mode):
    s = _with(ERRORS, mode=mode, instances=64, eps=0.3)
    honest = poll.verified_poll(events, s).first()
    assert honest["inflation_ok"] and honest["deflation_ok"]
    state = sketch.cells(events, s)
    bad = adversary.forge(sketch.sign(sketch.attach(state, events, s), s), "level", F.col("instance") == 1)
    reasons = {r["reason"] for r in verify.witnesses(sketch.bitmaps(state), bad, signing.registry(events, "event_id"), s).collect()}
    assert reasons == {"wrong_level", "missing_witness"}


def test_suppression_is_seen(spark, events):
    s = _with(ERRORS, instances=64, eps=0.2)
    state = adversary.clear_bits(sketch.cells(events, s), "NOT side AND level >= 3")
    w = sketch.sign(sketch.attach(state, events, s), s)
    got = poll.verified_poll(events, s, maps=sketch.bitmaps(state), given=w).first()
    assert got["inflation_ok"] and not got["deflation_ok"]


def test_sample_attacks(spark, events):
    at, s = sample.level_sample(events, 200, 0.1, ERRORS)
    items = sample.signed_items(s, ERRORS, ("event_type",))
    reg = signing.registry(events, "event_id")
    reasons = lambda x, c=at: {r["reason"] for r in sample.judged_items(x, reg, ERRORS, c).where("reason IS NOT NULL").collect()}
    assert reasons(items) == set() and reasons(items.union(items)) == {"duplicate"}
    assert reasons(adversary.move_level(items, F.col("level") == at)) == {"wrong_level"} and reasons(items, at + 1) == {"below_cutoff"}
    size = s.count()
    assert sample.size_check(size, 200, 0.1, 10_000, at) and sample.population_check(size, at, 10_000, 0.1, 0.2)
    raised, fewer = adversary.raise_cutoff(s, at, 2)
    assert not sample.size_check(fewer.count(), 200, 0.1, 10_000, raised)
    assert not sample.population_check(adversary.drop_items(s, 0.5).count(), at, 10_000, 0.1, 0.2)
    assert sample.size_check(30, 200, 0.1, 30, 0) and sample.size_range(200, 0.1) == (180, pytest.approx(440))


def test_biased_reservoirs_look_like_fair_ones(spark, events):
    states = baselines.reservoir(events.repartition(8), 100, ["event_id", "value"])
    fair, bent = baselines.merge_reservoirs(states, 100), baselines.merge_reservoirs(states, 100, F.col("value"))
    a, b = fair.agg(F.avg("value")).first()[0], bent.agg(F.avg("value")).first()[0]
    assert fair.count() == bent.count() == 100 and b < a / 3
    truth = events.agg(F.avg("value")).first()[0]
    assert abs(a - truth) < truth


# Accuracy and invariants


def test_estimates_are_near_the_truth(spark, events):
    for s in (_with(ERRORS, mode="kernel", instances=256), _with(ERRORS, mode="bucketed", instances=256), _with(ERRORS, family="xx", instances=128)):
        est = {r["side"]: r["estimate"] for r in poll.counts_by_side(sketch.bitmaps(sketch.cells(events, s)), s).collect()}
        assert abs(est[True] - 2014) < 0.25 * 2014 and abs(est[False] - 7986) < 0.25 * 7986


def test_edges(spark, events):
    none, every = _with(ERRORS, pred="false"), _with(ERRORS, pred="true")
    assert poll.verified_poll(events, none).first()["y_hat"] == 0 and poll.verified_poll(events, every).first()["w_hat"] == 0
    nulls = spark.createDataFrame([(1, None), (2, "error"), (3, "x")], "event_id long, event_type string")
    got = poll.tuple_poll(nulls, "event_type = 'error'").first()
    assert (got["yes"], got["tuples"]) == (1, 3) and poll.unary_poll(nulls, ERRORS).first()["no"] == 2
    assert poll.unary_poll(nulls, ERRORS.complement()).first()["yes"] == 2
    empty = events.limit(0)
    assert sketch.cells(empty, ERRORS).isEmpty() and poll.unary_poll(empty, ERRORS).first()["yes"] == 0
    assert estimate.plain_estimate([0] * 4, 4) == 0 and estimate.plain_estimate([1] * 4, 4) == pytest.approx(2 / estimate.PHI)
    assert estimate.relative_error(9, 10) == pytest.approx(0.1)
    assert sample.level_sample(empty, 10, 0.1, ERRORS)[1].isEmpty()


@pytest.mark.parametrize("theta", [0.1, 0.25, 0.5, 1.0])
def test_ladder_invariants(spark, small, theta):
    lines = spark.read.parquet(f"{small}/lineitem.parquet")
    universe = spark.read.parquet(f"{small}/orders.parquet").select(F.col("o_orderkey").alias("sensor_id"))
    v = ladder.sensor_values(lines, "l_orderkey", universe=universe).cache()
    rungs = ladder.ladder_for(v, theta)
    q = ladder.quantised_total(v, rungs).first()["quantised"]
    assert 60_000 / (1 + theta) <= q <= 60_000
    assert {0.1: 0.9448, 0.25: 0.9246, 0.5: 0.7856, 1.0: 0.8063}[theta] == round(q / 60_000, 4)
    assert math.isclose(sum(g for g in rungs.poll_weights), rungs.weights[-1])


def test_ladder_counts_and_tuple_polls(spark, events):
    v = ladder.sensor_values(events, "user_id")
    checks, total = ladder.rung_count(v, 0.5, 0.5, 64, 150)
    q = ladder.quantised_total(v, ladder.ladder_for(v, 0.5)).first()["quantised"]
    assert abs(total.first()["total_hat"] - q) < 0.3 * q and all(r["ok"] for r in checks.collect())
    signs = spark.createDataFrame([(i, (-1) ** i * 100) for i in range(400)], "s long, v long")
    signed = ladder.verified_signed_sum(signs, ladder.LadderSpec("s", "s", (), 0.5, 0.5, 64), "v").first()["total_hat"]
    assert abs(signed) < 0.5 * 20_000


def test_join_sizes_and_filters(spark, small):
    orders, lines = spark.read.parquet(f"{small}/orders.parquet"), spark.read.parquet(f"{small}/lineitem.parquet")
    s = PollSpec("j", "o_orderkey", ("o_orderkey",), "true", instances=256, mode="bucketed")
    bits, hashes = membership.bloom_size(15_000, 0.001)
    got = membership.join_size(orders, "o_orderkey", lines, "l_orderkey", s, bits, hashes, anti=True).first()
    assert abs(got["filter_hits"] - 257) <= 20 and membership.bloom_fpr(bits, 15_000, hashes) < 0.0011
    records = membership.join_size(orders, "o_orderkey", lines, "l_orderkey", s, bits, hashes, distinct=False).first()
    assert records["population"] == orders.count()
    labels = spark.read.parquet(f"{small}/labels.parquet")
    state = membership.bloom_bits(labels, "doc_id", F.expr("quality = 1"), 16_384, 4)
    assert membership.membership_check(labels, "doc_id", state, 16_384, 4).isEmpty()
    halves = [membership.bloom_bits(labels.where(f"doc_id % 2 = {i}"), "doc_id", F.expr("quality = 1"), 16_384, 4) for i in (0, 1)]
    assert {tuple(r) for r in membership.merge_bits(*halves).collect()} == {tuple(r) for r in state.collect()}
    few = membership.bloom_bits(labels, "doc_id", F.lit(True), 256, 4)
    cover = membership.min_cover(labels, "doc_id", F.lit(True), 256, 4)
    assert cover.count() < few.count()


def test_topologies_and_tracing(spark, events):
    edges = topology.tree(spark, 15)
    assert edges.where("depth = 3").count() == 8 and topology.tree_leaves(15) == (7, 8)
    e = events.withColumn("leaf", topology.leaf_of(F.col("event_id").cast("string"), 8, 7))
    cells = sketch.bitmaps(sketch.cells(e, ERRORS, ("leaf",)), ("leaf",))
    states, own = topology.node_states(cells, 2, 3), cells.withColumnRenamed("leaf", "node")
    up, down = forensics.trace_inflation(states, edges, own), forensics.trace_deflation(states, edges, own)
    assert up.isEmpty() and down.isEmpty() and forensics.classify_alarm(up, down) == "sketch_noise"
    cut = states.withColumn("bitmap", F.when(F.col("node") == 9, F.lit(0).cast("long")).otherwise(F.col("bitmap")))
    assert [r["node"] for r in forensics.trace_deflation(cut, edges, own).collect()] == [9]
    dist = topology.coverage_distribution(topology.tree(spark, 127), 127, 2)
    assert dist.orderBy("coverage").first()["aggregators"] == 64
    bias = spark.createDataFrame([(0.0, 0.0), (0.5, 0.2)], "coverage double, bias double")
    assert topology.expected_bias(dist, bias).first()["expected_bias"] == pytest.approx(0.2 / 127)


def test_baselines(spark, events):
    mean = baselines.PartialAggregate(lambda c: (float(c["value"].sum()), len(c["value"])), lambda a, b: (a[0] + b[0], a[1] + b[1]), lambda s: s[0] / s[1]).run(events.repartition(70), ["value"], 8)
    assert mean == pytest.approx(events.agg(F.avg("value")).first()[0])
    got = baselines.backhaul(events, ERRORS).first()
    assert (got["shipped"], got["rejected"], got["yes"]) == (10_000, 0, 2014)
    lies = events.withColumn("value", F.when(F.col("event_id") < 50, 1e9).otherwise(F.col("value")))
    r = baselines.robust_mean(lies, "value", 0.1).first()
    assert r["mean"] > 1e6 and r["trimmed"] < 100 and r["winsorised"] < 200


def test_strategies_on_bitmaps():
    rng = np.random.default_rng(0)
    keys = rng.integers(0, 2**62, 20_000)
    lev = sketch.kernel_levels(keys, 64)
    maps = np.bitwise_or.reduce(np.uint64(1) << lev.astype(np.uint64), axis=0)
    full = adversary.count_of(maps)
    assert abs(full - 20_000) < 6_000 and adversary.count_of(adversary.targeted(maps, 0)) == 0
    for target in (15_000, 5_000, 100):
        assert adversary.count_of(adversary.targeted(maps, target)) <= target
    no = adversary.targeted(maps, 9_000)
    got = adversary.safe(maps, no, 0.2, 30_000)
    assert adversary.count_of(got) + adversary.count_of(no) >= 0.8 * 30_000 and adversary.count_of(got) < full
    # A cut from the place on leaves nothing above it; one of the bit alone leaves what floats.
    a, b = adversary.shorten(maps, 100), adversary.shorten(maps, 100, "prefix_only")
    assert adversary.lowest_zeros(a).sum() == adversary.lowest_zeros(b).sum() == 100 and (a <= b).all()


@pytest.fixture(scope="module")
def runs(spark):
    found = experiments.all_runs(spark, "/root/testdata/sf0.1", 50, 256)
    return found.cache()


def test_benign_behaviour(runs):
    rows = metrics.rates(runs.where("strategy = 'benign'")).collect()
    for r in rows:
        if r["epsilon"] >= 0.1:
            assert r["oob_rate"] <= 0.08 and r["false_negative_rate"] <= 0.08
        if r["epsilon"] >= 0.15:
            assert r["oob_rate"] <= 0.04
    worst = {e: max(r["oob_rate"] for r in rows if r["epsilon"] == e) for e in (0.05, 0.1, 0.25)}
    assert worst[0.05] > worst[0.1] >= worst[0.25]


def test_targeted_behaviour(runs):
    rows = {(r["selectivity"], round(r["target"], 4), r["coverage"], r["epsilon"]): r for r in metrics.rates(runs.where("strategy = 'targeted'"), ("selectivity", "target", "coverage", "epsilon")).collect()}
    for sel in (0.2, 0.5, 0.7):
        for c in (1 / 64, 1 / 16, 1 / 4):
            assert abs(rows[sel, 0.0, c, 0.25]["mean_selectivity"] - sel * (1 - c)) < 0.03
    # The sharp drop: below 0.375 an alarm is right, above it counts as a false positive.
    assert rows[0.7, 0.35, 1.0, 0.25]["alarm_rate"] == 1 and rows[0.7, 0.35, 1.0, 0.25]["false_positive_rate"] == 0
    assert rows[0.7, 0.4375, 1.0, 0.25]["false_positive_rate"] > 0.5
    assert rows[0.2, 0.0, 1.0, 0.15]["false_positive_rate"] > 0.5  # no drop: the bound is below 0
    assert rows[0.7, 0.0, 0.25, 0.15]["false_positive_rate"] > 0 and rows[0.7, 0.0, 0.25, 0.25]["false_positive_rate"] == 0
    assert rows[0.5, 0.0, 0.25, 0.15]["false_positive_rate"] > 0 and rows[0.5, 0.0, 0.25, 0.25]["false_positive_rate"] == 0


def test_safe_behaviour(runs):
    for r in metrics.rates(runs.where("strategy = 'safe'")).collect():
        if r["coverage"] == 1.0:
            assert r["alarm_rate"] <= 0.04  # only where the honest counts already failed
            if r["selectivity"] >= 0.5:
                assert abs(r["deflation_bias"] - r["epsilon"]) < 0.02
        elif r["coverage"] < 0.25:
            assert r["deflation_bias"] < r["epsilon"]


def test_measures(spark, events):
    at, s = sample.level_sample(events, 500, 0.1, ERRORS)
    found = sample.heavy_hitters(s, at, "event_type", 0.1, 10_000)
    truth = events.groupBy(F.col("event_type").alias("value")).agg(F.count(F.lit(1)).alias("n"))
    got = metrics.hitter_scores(found, truth, 0.1, 0.05, 10_000).first()
    assert got["precision"] == 1 and got["recall"] == 1
    err = metrics.rank_error(events, "value", sample.quantiles(s, "value", [0.25, 0.5, 0.75])).collect()
    assert max(r["rank_error"] for r in err) < 0.1
    assert metrics.state_bytes(10**6, 256, 1000, 0.1)["fm"] < metrics.state_bytes(10**6, 256, 1000, 0.1)["unary"]
    curve = metrics.detection_curve(spark.createDataFrame([(1, True), (1, False), (2, True)], "size int, alarm boolean"), "size").collect()
    assert {r["size"]: r["detected"] for r in curve} == {1: 0.5, 2: 1.0}
    log = spark.createDataFrame([(1, 1), (2, 1), (2, 1), (5, -1)], "ts int, change int")
    assert forensics.population_at(log, 3).first()["population"] == 3
    assert metrics.run_stats("x", lambda: 3)["value"] == 3


def test_sql_surface(spark, events):
    sql_functions.register(spark)
    events.createOrReplaceTempView("ev")
    got = spark.sql("""SELECT side, fm_estimate(sum(fm_lowest_zero(bitmap)), 16) AS e FROM (
        SELECT event_type = 'error' AS side, j, bit_or(shiftleft(1L, fm_level(fm_hash(cast(j AS string), cast(event_id AS string))))) AS bitmap FROM ev LATERAL VIEW explode(sequence(0, 15)) AS j GROUP BY 1, 2) GROUP BY side""").collect()
    want = {r["side"]: r["estimate"] for r in poll.counts_by_side(sketch.bitmaps(sketch.cells(events, ERRORS)), ERRORS).collect()}
    assert {r["side"]: pytest.approx(r["e"]) for r in got} == want
    assert spark.sql("SELECT count(*) AS n FROM rung_ladder(17, 0.5D)").first()["n"] == 7
    assert spark.sql("SELECT one_side FROM message_grid(256, 5) WHERE population = 100000").first()[0] == pytest.approx(4252.07, abs=0.01)
    key = bytes(range(32))
    sig, public = ed25519.sign(key, b"abc"), ed25519.public_key(key)
    assert spark.sql(f"SELECT ed25519_verify(unhex('{public.hex()}'), 'abc', unhex('{sig.hex()}')) AS ok").first()["ok"]


def test_plans_keep_fixed_width_aggregates(spark, small):
    lines = spark.read.parquet(f"{small}/lineitem.parquet")
    plan = sketch.cells(lines, RETURNED)._jdf.queryExecution().executedPlan().toString()
    assert "HashAggregate" in plan and "SortAggregate" not in plan and "Python" not in plan
    scan = plan[plan.index("FileScan") :]
    assert "l_comment" not in scan and "l_extendedprice" not in scan and "PushedFilters: []" in scan
