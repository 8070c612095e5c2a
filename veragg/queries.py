"""Queries over the given tables, one for each method, variant, baseline, measure and workload."""

from __future__ import annotations

import functools
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import spec as tolerances
from .functions.hashing import h60, one_bit
from .functions.signing import registry
from .operators import baselines, durable, estimate, ladder, membership, poll, sample, sketch, verify
from .plans import adversary, experiments, forensics, metrics, topology
from .sources.shipping import ship
from .sources.tables import table
from .spec import PollSpec
from .streaming import windows

R = 16
ERRORS = PollSpec("q1", "event_id", ("event_id",), "event_type = 'error'", eps=0.3, instances=R)
FILLED = PollSpec("q2", "o_orderkey", ("o_orderkey",), "o_orderstatus = 'F'", eps=0.3, instances=R)
RETURNED = PollSpec("q3", "l_suppkey", ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"), "l_returnflag = 'R'", eps=0.3, instances=R)
ENGLISH = PollSpec("q4", "doc_id", ("doc_id",), "lang = 'en'", eps=0.3, instances=R)
K, EPS, SIGMA = 200, 0.1, 0.2
BLOOM_BITS, BLOOM_HASHES = 16_384, 4
THETA = 0.5

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}


def query(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    @functools.wraps(f)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ship(spark)
        return f(spark, sf_dir)

    QUERIES[f.__name__] = run
    return run


def rounded(df: DataFrame, *columns: str, digits: int = 6) -> DataFrame:
    return df.withColumns({c: F.round(F.col(c), digits) for c in columns})


def _events(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events")


def _orders(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders")


# Exact and unary polls ------------------------------------------------------------------------------------------------


@query
def poll_exact(spark, d):
    return poll.predicate_poll(_events(spark, d), "user_id", "event_type = 'error'")


@query
def tuple_poll(spark, d):
    return poll.tuple_poll(table(spark, d, "lineitem"), "l_returnflag = 'R'")


@query
def poll_unary_bitmap(spark, d):
    return poll.unary_poll(_events(spark, d), ERRORS)


@query
def average_partial_state(spark, d):
    e = _events(spark, d)
    states = baselines.average_state(e.withColumn("cents", F.round(F.col("value") * 100).cast("long")), F.col("cents"), ("event_type",))
    return rounded(baselines.average_of(states), "average")


@query
def backhaul_count(spark, d):
    return baselines.backhaul(_events(spark, d), ERRORS)


@query
def natural_polls(spark, d):
    polls = [("events", "event_type = 'error'"), ("events", "value >= 34.77"), ("events", "value >= 18.11"), ("orders", "o_orderstatus = 'F'"), ("lineitem", "l_returnflag = 'R'"), ("documents", "lang = 'en'"), ("labels", "toxic = 1"), ("labels", "quality = 1"), ("conversations", "role = 'user'")]
    parts = [poll.tuple_poll(table(spark, d, t), p).select(F.lit(t).alias("relation"), F.lit(p).alias("pred"), "yes", "tuples") for t, p in polls]
    return functools.reduce(DataFrame.unionByName, parts)


# FM sketches ----------------------------------------------------------------------------------------------------------


@query
def fm_bitmaps(spark, d):
    return sketch.bitmaps(sketch.cells(_events(spark, d), ERRORS))


@query
def fm_affine_bitmaps(spark, d):
    return sketch.bitmaps(sketch.cells(_events(spark, d), _with(ERRORS, family="affine")))


@query
def fm_estimate(spark, d):
    return rounded(estimate.estimate(sketch.bitmaps(sketch.cells(_events(spark, d), ERRORS)), R), "estimate")


@query
def fm_estimate_small_range(spark, d):
    return rounded(estimate.estimate(sketch.bitmaps(sketch.cells(_events(spark, d), ERRORS)), R, small_range=True), "estimate")


@query
def fm_estimate_level_fraction(spark, d):
    return rounded(estimate.level_fraction(sketch.cells(_events(spark, d), ERRORS), R, 0.15), "f", "estimate")


@query
def fm_bucketed(spark, d):
    return rounded(estimate.estimate(sketch.bitmaps(sketch.cells(_events(spark, d), _with(ERRORS, mode="bucketed", instances=256))), 256, bucketed=True), "estimate")


@query
def fm_merge_union(spark, d):
    e = _events(spark, d)
    parts = [sketch.cells(e.where(F.pmod("event_id", F.lit(3)) == i), ERRORS) for i in range(3)]
    return sketch.bitmaps(sketch.merge(*parts))


@query
def fm_kernel_estimate(spark, d):
    """Arrow kernel and 64-bit mixer; rows only, as SQL has no such hash."""
    return rounded(estimate.estimate(sketch.bitmaps(sketch.cells(_events(spark, d), _with(ERRORS, mode="kernel", instances=256))), 256), "estimate")


@query
def fm_xx_estimate(spark, d):
    return rounded(estimate.estimate(sketch.bitmaps(sketch.cells(_events(spark, d), _with(ERRORS, family="xx", instances=64))), 64), "estimate")


def _with(s: PollSpec, **changes) -> PollSpec:
    from dataclasses import replace

    return replace(s, **changes)


# Signed sketches and verification -------------------------------------------------------------------------------------


@query
def signed_fm_witnesses(spark, d):
    e = _events(spark, d)
    return sketch.attach(sketch.cells(e, ERRORS), e, ERRORS).select("side", "instance", "level", "key64", "sensor_id")


@query
def signed_fm_signatures(spark, d):
    return sketch.signed_fm(_events(spark, d), ERRORS).select("side", "instance", "level", "sensor_id", "sig")


@query
def signed_fm_multi_record(spark, d):
    return sketch.signed_fm(table(spark, d, "lineitem"), RETURNED).select("side", "instance", "level", "sensor_id", "sig")


def _report(spark, d, change):
    e = _events(spark, d)
    state = sketch.cells(e, ERRORS)
    given = change(sketch.sign(sketch.attach(state, e, ERRORS), ERRORS))
    return verify.witnesses(sketch.bitmaps(state), given, registry(e, "event_id"), ERRORS)


@query
def witness_verify_clean(spark, d):
    return _report(spark, d, lambda w: w).groupBy("reason").agg(F.count(F.lit(1)).alias("n"))


@query
def witness_verify_forged(spark, d):
    def change(w):
        for i, kind in enumerate(("signature", "level", "side", "sensor", "query")):
            w = adversary.forge(w, kind, F.col("instance") == i)
        return w.where("instance <> 5").unionByName(w.where("instance = 6"))

    return _report(spark, d, change).groupBy("reason").agg(F.count(F.lit(1)).alias("n"))


@query
def witness_verify_injected(spark, d):
    e = _events(spark, d)
    state = sketch.cells(e, ERRORS)
    given = sketch.sign(sketch.attach(state, e, ERRORS), ERRORS)
    return verify.witnesses(adversary.inject_bits(sketch.bitmaps(state), 20), given, registry(e, "event_id"), ERRORS).groupBy("side", "reason").agg(F.count(F.lit(1)).alias("n"))


@query
def poll_verified(spark, d):
    return rounded(poll.verified_poll(_events(spark, d), ERRORS), "y_hat", "w_hat", "low", "high")


@query
def poll_verified_by_group(spark, d):
    return rounded(poll.verified_poll_by(_orders(spark, d), FILLED, ("o_orderpriority",)), "y_hat", "w_hat", "low", "high")


@query
def poll_by_group_estimates(spark, d):
    """The same estimates without any check."""
    return rounded(poll.poll_by(_orders(spark, d), FILLED, ("o_orderpriority",)), "y_hat", "w_hat")


@query
def poll_fused(spark, d):
    specs = [_with(ERRORS, query_id=f"f{i}", pred=p) for i, p in enumerate(("event_type = 'error'", "value >= 34.77", "value >= 18.11"))]
    return rounded(poll.fused_polls(_events(spark, d), specs), "y_hat", "w_hat")


@query
def poll_cube(spark, d):
    return rounded(poll.poll_sets(table(spark, d, "documents").select("doc_id", "lang", "source"), _with(ENGLISH, pred="source = 'src0'"), ("lang", "source")), "y_hat", "w_hat", "low", "high")


@query
def poll_rollup(spark, d):
    return rounded(poll.poll_sets(_orders(spark, d), FILLED, ("o_orderpriority", "o_orderstatus"), "rollup"), "y_hat", "w_hat", "low", "high")


@query
def poll_bounds(spark, d):
    """The guaranteed interval of a poll that passed, at the exact count."""
    exact = poll.tuple_poll(_events(spark, d), "event_type = 'error'").select(F.col("yes").cast("double").alias("y"), F.col("tuples").cast("double").alias("n"))
    e = F.lit(0.15)
    return rounded(exact.select("y", "n", (F.col("y") - e * (2 * F.col("n") - F.col("y"))).alias("low"), (F.col("y") * (1 + e)).alias("high"), (e * (2 * F.col("n") / F.col("y") - 1)).alias("relative")), "low", "high", "relative")


@query
def poll_direct_fallback(spark, d):
    return poll.poll_with_direct_fallback(_events(spark, d), _with(ERRORS, pred="event_type = 'error' AND value > 114", instances=64), 0.7)


@query
def poll_redundant_paths(spark, d):
    e, maps = _events(spark, d), []
    for salt in ("t1", "t2"):
        leaves = e.withColumn("leaf", topology.leaf_of(F.col("event_id").cast("string"), 8, 7, salt))
        cells = sketch.bitmaps(sketch.cells(leaves, ERRORS, ("leaf",)), ("leaf",))
        # In each tree another half of the leaves is lost; what a sensor sends on either path arrives.
        maps.append(adversary.drop_psr(cells, [7, 8, 9, 10] if salt == "t1" else [11, 12, 13, 14], "leaf").select("side", "instance", "bitmap"))
    return sketch.merge_bitmaps(*maps)


@query
def path_survival(spark, d):
    s = _events(spark, d).select(F.col("event_id").alias("sensor_id"))
    routes = s.select("sensor_id", F.explode(F.array(F.struct(F.lit(1).alias("route"), topology.leaf_of(F.col("sensor_id").cast("string"), 8, 7, "t1").alias("node")), F.struct(F.lit(2).alias("route"), topology.leaf_of(F.col("sensor_id").cast("string"), 8, 7, "t2").alias("node")))).alias("x")).select("sensor_id", "x.route", "x.node")
    hostile = spark.range(7, 11).select(F.col("id").alias("node"))
    return topology.path_survival(s, routes, hostile).groupBy("survives").agg(F.count(F.lit(1)).alias("n"))


# Samples --------------------------------------------------------------------------------------------------------------


@query
def level_histogram(spark, d):
    return sample.level_histogram(sample.with_level(_events(spark, d), ERRORS))


@query
def level_sample_cutoff(spark, d):
    return sample.cutoff(sample.level_histogram(sample.with_level(_events(spark, d), ERRORS)), K, EPS)


@query
def level_sample_items(spark, d):
    return sample.level_sample(_events(spark, d), K, EPS, ERRORS)[1].select("event_id", "level")


@query
def level_sample_one_pass(spark, d):
    e = _events(spark, d)
    return sample.level_sample_known(e, K, EPS, ERRORS, e.count())[1].select("event_id", "level")


@query
def level_sample_merged(spark, d):
    e = _events(spark, d)
    parts = [sample.level_sample(e.where(F.pmod("event_id", F.lit(4)) == i), K, EPS, ERRORS) for i in range(4)]
    return sample.merged(parts, K, EPS)[1].select("event_id", "level")


@query
def level_sample_signed(spark, d):
    s = sample.level_sample(_events(spark, d), K, EPS, ERRORS)[1]
    return sample.signed_items(s, ERRORS, ("event_type",)).select("sensor_id", "level", "sig")


@query
def level_sample_checks(spark, d):
    e = _events(spark, d)
    n = e.count()
    at, s = sample.level_sample(e, K, EPS, ERRORS)
    size = F.count(F.lit(1))
    return s.agg(F.lit(at).alias("cutoff"), size.alias("size"), (size >= (1 - EPS) * K).alias("size_ok"), (F.pow(F.lit(2.0), F.lit(at)) * size >= (1 - EPS * SIGMA**0.5) * n).alias("population_ok"))


@query
def sample_tuples(spark, d):
    """Sensors with many records: the sample is over records."""
    at, s = sample.level_sample(table(spark, d, "lineitem"), K, EPS, RETURNED)
    return rounded(sample.poll_from_sample(s, at, "l_returnflag = 'R'"), "yes")


@query
def sample_poll(spark, d):
    at, s = sample.level_sample(_events(spark, d), K, EPS, ERRORS)
    return rounded(sample.poll_from_sample(s, at, "event_type = 'error'"), "yes")


@query
def sample_quantiles(spark, d):
    return sample.quantiles(sample.level_sample(_events(spark, d), K, EPS, ERRORS)[1], "value", [0.1, 0.25, 0.5, 0.75, 0.9])


@query
def sample_quantile_rank_error(spark, d):
    e = _events(spark, d)
    answers = sample.quantiles(sample.level_sample(e, K, EPS, ERRORS)[1], "value", [0.25, 0.5, 0.75])
    return rounded(metrics.rank_error(e, "value", answers), "rank_error")


@query
def sample_heavy_hitters(spark, d):
    e = _events(spark, d)
    at, s = sample.level_sample(e, K, EPS, ERRORS)
    return sample.heavy_hitters(s, at, "event_type", 0.1, e.count())


@query
def sample_groupby(spark, d):
    at, s = sample.level_sample(_events(spark, d).withColumn("cents", F.round(F.col("value") * 100).cast("long")), K, EPS, ERRORS)
    return rounded(sample.groupby(s, at, ("event_type",), "cents"), "n", "total", "mean")


@query
def sample_documents(spark, d):
    return sample.level_sample(table(spark, d, "documents").select("doc_id", "lang", "source", "n_chars"), 100, EPS, ENGLISH)[1].select("doc_id", "lang", "source", "level")


@query
def sample_embeddings(spark, d):
    s = PollSpec("q5", "vec_id", ("vec_id",), "label = 0")
    return sample.level_sample(table(spark, d, "embeddings"), 100, EPS, s)[1].select("vec_id", "label", "level")


@query
def reservoir_hash_twin(spark, d):
    return baselines.hash_sample(_events(spark, d), K, ("event_id",)).select("event_id", "draw")


@query
def reservoir_biased(spark, d):
    """The honest and the biased merge of reservoirs are of one size, and no check tells them apart; the bias shows in the mean only, which
    nobody at the root knows. A level sample cannot be bent: its records follow from their hashes. Draws are random, so ranges of
    the means are reported: whether they lie within a tenth of the true mean."""
    e = _events(spark, d)
    truth = e.agg(F.avg("value").alias("m")).first()["m"]
    states = baselines.reservoir(e.repartition(8), K, ["event_id", "value"])  # eight aggregators
    merges = {"fair": baselines.merge_reservoirs(states, K), "biased": baselines.merge_reservoirs(states, K, F.col("value")), "level_sample": sample.level_sample(e, K, EPS, ERRORS)[1]}
    tell = lambda name, df: df.agg(F.lit(name).alias("sample"), (F.count(F.lit(1)) >= (1 - EPS) * K).alias("size_ok"), (F.abs(F.avg("value") - truth) <= 0.3 * truth).alias("mean_ok"))
    return functools.reduce(DataFrame.unionByName, [tell(name, df) for name, df in merges.items()])


@query
def attack_raise_cutoff(spark, d):
    """A sample whose cutoff was raised by two without need fails both checks."""
    e = _events(spark, d)
    n = e.count()
    at, s = adversary.raise_cutoff(sample.level_sample(e, K, EPS, ERRORS)[1], sample.level_sample(e, K, EPS, ERRORS)[0], 2)
    size = F.count(F.lit(1))
    return s.agg(F.lit(at).alias("cutoff"), size.alias("size"), (size >= (1 - EPS) * K).alias("size_ok"))


@query
def attack_drop_items(spark, d):
    e = _events(spark, d)
    n = e.count()
    at, s = sample.level_sample(e, K, EPS, ERRORS)
    size = F.count(F.lit(1))
    return adversary.drop_items(s, 0.5).agg(size.alias("size"), (F.pow(F.lit(2.0), F.lit(at)) * size >= (1 - EPS * SIGMA**0.5) * n).alias("population_ok"))


# Ladders --------------------------------------------------------------------------------------------------------------


def _lines(spark, d):
    universe = _orders(spark, d).select(F.col("o_orderkey").alias("sensor_id"))
    return ladder.sensor_values(table(spark, d, "lineitem").select("l_orderkey"), "l_orderkey", universe=universe)


@query
def rung_exact(spark, d):
    v = _lines(spark, d)
    return ladder.rung_counts_exact(v, ladder.ladder_for(v, THETA))


@query
def rung_quantised_total(spark, d):
    v = _lines(spark, d)
    return rounded(ladder.quantised_total(v, ladder.ladder_for(v, THETA)), "quantised", digits=3)


@query
def rung_estimates(spark, d):
    v = _lines(spark, d)
    rungs = ladder.ladder_for(v, THETA)
    return rounded(ladder.rung_estimates(ladder.rung_bitmaps(v, rungs, R), rungs, R), "u_hat", "w_hat")


@query
def rung_checks(spark, d):
    v = _lines(spark, d)
    return rounded(ladder.rung_count(v, THETA, 0.5, R, _orders(spark, d).select("o_orderkey").distinct().count())[0], "u_hat", "w_hat", "prev_hat")


@query
def rung_total(spark, d):
    v = _lines(spark, d)
    return rounded(ladder.rung_count(v, THETA, 0.5, R, 1)[1], "total_hat", digits=3)


def _one(spark, **values):
    return spark.range(1).select(*[F.lit(v).alias(k) for k, v in values.items()])


QUANTITY = "cast(l_quantity AS bigint)"


def _ladder(query_id: str, sensor: str, *amounts: tuple[str, str], theta: float = THETA, eps: float = 0.5) -> ladder.LadderSpec:
    return ladder.LadderSpec(query_id, sensor, amounts, theta, eps, R)


def _total(df: DataFrame) -> DataFrame:
    return rounded(df, "total_hat", "low", "high", digits=3)


@query
def rung_verified(spark, d):
    """Every rung of the ladder of lines for each order, with its witnesses verified and its sides added up."""
    universe = _orders(spark, d).select(F.col("o_orderkey").alias("sensor_id"))
    rungs, _ = ladder.verified_totals(table(spark, d, "lineitem"), _ladder("r1", "l_orderkey", ("count", "1")), universe=universe)
    return rounded(rungs.select("poll", "threshold", "u_hat", "w_hat", "prev_hat", "rejected", "inflation_ok", "deflation_ok", "ok"), "u_hat", "w_hat", "prev_hat")


@query
def sum_verified(spark, d):
    return _total(ladder.verified_sum(table(spark, d, "lineitem"), _ladder("r2", "l_suppkey", ("sum", QUANTITY))))


@query
def sum_user_value(spark, d):
    return _total(ladder.verified_sum(_events(spark, d), _ladder("r3", "user_id", ("sum", "cast(round(value * 100) AS bigint)"))))


@query
def avg_verified(spark, d):
    return rounded(ladder.verified_avg(table(spark, d, "lineitem"), _ladder("r4", "l_suppkey"), QUANTITY), "average_hat", "low", "high")


@query
def tuple_poll_verified(spark, d):
    return rounded(ladder.verified_tuple_poll(_events(spark, d), _ladder("r5", "user_id"), "event_type = 'error'"), "all_hat", "yes_hat", "no_hat", digits=3)


@query
def sum_signed(spark, d):
    """Balances of either sign by nation: the ladder of the positive parts less that of the negative ones."""
    return _total(ladder.verified_signed_sum(table(spark, d, "customer"), _ladder("r6", "c_nationkey"), "cast(round(c_acctbal) AS bigint)"))


@query
def tuple_count_thetas(spark, d):
    """Records for each supplier and user, by ladders of four ratios: the exact total, the total of the rounded values and the verified
    estimate."""
    parts = []
    for name, sensor in (("lineitem", "l_suppkey"), ("events", "user_id")):
        df = table(spark, d, name)
        values = ladder.sensor_values(df, sensor)
        for theta in (0.1, 0.25, 0.5, 1.0):
            rungs = ladder.ladder_for(values, theta)
            exact = values.agg(F.sum("n").alias("exact")).select("exact", F.lit(1).alias("x"))
            total = ladder.verified_sum(df, _ladder("r7", sensor, ("count", "1"), theta=theta)).select("total_hat", "rejected", "ok", F.lit(1).alias("y"))
            quantised = ladder.quantised_total(values, rungs).select("quantised", F.lit(1).alias("z"))
            row = exact.join(total, F.col("x") == F.col("y")).join(quantised, F.col("x") == F.col("z"))
            parts.append(row.select(F.lit(name).alias("relation"), F.lit(theta).alias("theta"), "exact", "quantised", "total_hat", "rejected", "ok"))
    return rounded(functools.reduce(DataFrame.unionByName, parts), "quantised", "total_hat", digits=3)


def _lines_state(spark, d):
    df = table(spark, d, "lineitem").select("l_orderkey")
    universe = _orders(spark, d).select(F.col("o_orderkey").alias("sensor_id"))
    spec = _ladder("r1", "l_orderkey", ("count", "1"))
    values = durable.settle(ladder.ladder_values(df, spec, universe))
    rungs = ladder.ladder_for(values, THETA)
    cells = durable.settle(ladder.rung_cells(values, rungs, spec))
    maps = cells.groupBy("ladder", "poll", "side", "instance").agg(F.bit_or(one_bit(F.col("level"))).alias("bitmap"))
    return values, registry(universe, "sensor_id"), rungs, spec, maps, durable.settle(ladder.rung_witnesses(cells, values, spec))


@query
def rung_verify_forged(spark, d):
    """Witnesses of rungs with false values, of other ladders, replayed and with forged signatures."""
    values, reg, rungs, spec, maps, given = _lines_state(spark, d)
    record = F.col("record")
    lie = lambda n: F.struct(record["sensor_id"].alias("sensor_id"), record["of"].alias("of"), n.alias("n"))
    change = F.when(F.col("instance") == 0, lie(record["n"] + 1000)).when(F.col("instance") == 1, F.struct(record["sensor_id"].alias("sensor_id"), F.lit("other").alias("of"), record["n"].alias("n"))).otherwise(record)
    w = given.withColumn("record", change)
    w = adversary.forge(adversary.forge(w, "signature", F.col("instance") == 2), "query", F.col("instance") == 3)
    return ladder.rung_report(maps, w, reg, rungs, spec).groupBy("poll", "instance", "reason").agg(F.count(F.lit(1)).alias("n")).where("reason <> 'missing_witness'")


@query
def rung_suppressed(spark, d):
    """An aggregator drops the yes side of the third poll: its check fails, and so does the total's."""
    values, reg, rungs, spec, maps, given = _lines_state(spark, d)
    cut = "poll = 2 AND side"
    out = ladder.verified_rungs(values, reg, rungs, spec, maps.where(f"NOT ({cut})"), given.where(f"NOT ({cut})"))
    return rounded(out.where("poll <= 3").select("poll", "u_hat", "w_hat", "prev_hat", "rejected", "ok"), "u_hat", "w_hat", "prev_hat")


@query
def sum_signed_parts(spark, d):
    plus, minus = ladder.signed_parts(table(spark, d, "customer"), "c_nationkey", F.round(F.col("c_acctbal")).cast("long"))
    return plus.withColumn("part", F.lit("plus")).unionByName(minus.withColumn("part", F.lit("minus"))).groupBy("part").agg(F.sum("n").alias("total"))


# Filters and join sizes -----------------------------------------------------------------------------------------------

GOOD = PollSpec("q6", "doc_id", ("doc_id",), "quality = 1", eps=0.3, instances=R)


@query
def bloom_bits(spark, d):
    return membership.bloom_bits(table(spark, d, "labels"), "doc_id", GOOD.side(), BLOOM_BITS, BLOOM_HASHES)


@query
def bloom_witnesses(spark, d):
    return membership.bloom_witnesses(table(spark, d, "labels"), "doc_id", GOOD, BLOOM_BITS, BLOOM_HASHES).select("side", "bit", "sensor_id", "sig")


@query
def bloom_verify(spark, d):
    labels = table(spark, d, "labels")
    w = membership.bloom_witnesses(labels, "doc_id", GOOD, BLOOM_BITS, BLOOM_HASHES)
    w = w.withColumn("sig", F.when(F.col("bit") % 10 == 0, F.lit("forged")).otherwise(F.col("sig")))
    report = membership.verify_bits(membership.bloom_bits(labels, "doc_id", GOOD.side(), BLOOM_BITS, BLOOM_HASHES), w, "doc_id", registry(labels, "doc_id"), GOOD, BLOOM_BITS, BLOOM_HASHES)
    return report.groupBy("reason").agg(F.count(F.lit(1)).alias("n"))


@query
def bloom_membership_check(spark, d):
    """Bits of the yes filter vanish; the ids that then hit neither filter show it."""
    labels = table(spark, d, "labels")
    state = membership.bloom_bits(labels, "doc_id", GOOD.side(), BLOOM_BITS, BLOOM_HASHES).where("NOT (side AND bit % 5 = 0)")
    return membership.membership_check(labels.select("doc_id"), "doc_id", state, BLOOM_BITS, BLOOM_HASHES)


@query
def bloom_measured_fpr(spark, d):
    labels = table(spark, d, "labels")
    state = membership.bloom_bits(labels, "doc_id", F.lit(True), 4096, BLOOM_HASHES)
    outside = spark.range(10_000_000, 10_002_000).select(F.col("id").alias("doc_id"))
    return rounded(membership.measured_fpr(outside, "doc_id", state, 4096, BLOOM_HASHES), "rate")


@query
def bloom_min_cover(spark, d):
    cover = membership.min_cover(table(spark, d, "labels"), "doc_id", GOOD.side(), BLOOM_BITS, BLOOM_HASHES)
    return cover.groupBy("side").agg(F.count(F.lit(1)).alias("witnesses"))


JOINS = PollSpec("q7", "o_custkey", ("o_custkey",), "true", eps=0.3, instances=R)
#: False positives of the filters that join sizes rest on; bits and hashes follow from it and the number of keys.
FILTER_RATE = 1e-4


def _join_size(left, left_key, right, right_key, anti=False, pred=None):
    """The verified size of a join through signed filters that are made for the distinct keys of right."""
    keys = right.where(F.col(right_key).isNotNull()).select(right_key).distinct().count()
    bits, hashes = membership.bloom_size(keys, FILTER_RATE)
    return rounded(membership.join_size(left, left_key, right, right_key, JOINS, bits, hashes, anti=anti, pred=pred), "y_hat", "w_hat", "low", "high")


@query
def intersection_size(spark, d):
    return _join_size(_orders(spark, d), "o_custkey", _events(spark, d), "user_id")


@query
def semijoin_size(spark, d):
    lines = table(spark, d, "lineitem")
    return _join_size(_orders(spark, d), "o_orderkey", lines, "l_orderkey", pred="l_returnflag = 'R'")


@query
def antijoin_size(spark, d):
    return _join_size(_orders(spark, d), "o_orderkey", table(spark, d, "lineitem"), "l_orderkey", anti=True)


@query
def customers_without_orders(spark, d):
    return _join_size(table(spark, d, "customer"), "c_custkey", _orders(spark, d), "o_custkey", anti=True)


@query
def join_filter_suppressed(spark, d):
    """The aggregator clears a fifth of the filter's bits: witnesses of clear bits and known ids that no filter holds show it."""
    lines = table(spark, d, "lineitem")
    sides = membership.key_sides(lines, "l_orderkey")
    bits, hashes = membership.bloom_size(sides.count(), FILTER_RATE)
    cut = membership.bloom_bits(sides, "__id", F.col("side"), bits, hashes).where("bit % 5 <> 0")
    return membership.join_size(_orders(spark, d), "o_orderkey", lines, "l_orderkey", JOINS, bits, hashes, state=cut).select("filter_rejected", "filter_lost", "ok")


@query
def join_sizes_exact(spark, d):
    return membership.exact_join_sizes(_orders(spark, d), "o_orderkey", table(spark, d, "lineitem"), "l_orderkey")


# Topologies, attacks, tracing -----------------------------------------------------------------------------------------


def _tree(spark, d):
    """A binary tree of 15 nodes over events: edges, leaf bitmaps and the honest states of all nodes."""
    e = _events(spark, d).withColumn("leaf", topology.leaf_of(F.col("event_id").cast("string"), 8, 7))
    cells = sketch.bitmaps(sketch.cells(e, ERRORS, ("leaf",)), ("leaf",))
    return topology.tree(spark, 15), cells, topology.node_states(cells, 2, 3)


@query
def topology_root(spark, d):
    return _tree(spark, d)[2].where("node = 0").select("side", "instance", "bitmap")


@query
def topology_dag_root(spark, d):
    e = _events(spark, d).withColumn("leaf", topology.leaf_of(F.col("event_id").cast("string"), 4, 9))
    cells = sketch.bitmaps(sketch.cells(e, ERRORS, ("leaf",)), ("leaf",))
    return topology.dag_states(cells, topology.dag(spark, 4, 3), 3).where("node = 0").select("side", "instance", "bitmap")


@query
def coverage_distribution(spark, d):
    return rounded(topology.coverage_distribution(topology.tree(spark, 127), 127, 2), "coverage", digits=9)


@query
def trace_deflation(spark, d):
    edges, cells, states = _tree(spark, d)
    said = states.withColumn("bitmap", F.when((F.col("node") == 3) & F.col("side"), F.col("bitmap").bitwiseAND(F.lit(7).cast("long"))).otherwise(F.col("bitmap")))
    # What lies above the hostile node is merged honestly from what it said.
    kids = said.where("node IN (3, 4)").groupBy("side", "instance").agg(F.bit_or("bitmap").alias("b1"))
    up1 = kids.select(F.lit(1).cast("long").alias("node"), "side", "instance", F.col("b1").alias("bitmap"))
    up0 = up1.unionByName(said.where("node = 2")).groupBy("side", "instance").agg(F.bit_or("bitmap").alias("bitmap")).withColumn("node", F.lit(0).cast("long"))
    reported = said.where("node > 1").unionByName(up1).unionByName(up0)
    return forensics.trace_deflation(reported, edges, cells.withColumnRenamed("leaf", "node"))


@query
def trace_inflation(spark, d):
    edges, cells, states = _tree(spark, d)
    said = states.withColumn("bitmap", F.when((F.col("node") == 5) & F.col("side"), F.col("bitmap").bitwiseOR(F.lit((1 << 24) - 1))).otherwise(F.col("bitmap")))
    above = said.where("node IN (5, 6)").groupBy("side", "instance").agg(F.bit_or("bitmap").alias("bitmap")).withColumn("node", F.lit(2).cast("long"))
    root = above.unionByName(said.where("node = 1")).groupBy("side", "instance").agg(F.bit_or("bitmap").alias("bitmap")).withColumn("node", F.lit(0).cast("long"))
    reported = said.where("node NOT IN (0, 2)").unionByName(above).unionByName(root)
    return forensics.trace_inflation(reported, edges, cells.withColumnRenamed("leaf", "node"))


@query
def attack_drop_psr(spark, d):
    """Half of the leaves vanish with all they carry: both counts fall and the complement check sees it."""
    _, cells, _ = _tree(spark, d)
    maps = sketch.merge_bitmaps(adversary.drop_psr(cells, [7, 8, 9, 10], "leaf").select("side", "instance", "bitmap"))
    return rounded(estimate.estimate(maps, R), "estimate")


@query
def attack_clear_bits(spark, d):
    e = _events(spark, d)
    state = adversary.clear_bits(sketch.cells(e, ERRORS), "side AND level >= 5")
    return rounded(estimate.estimate(sketch.bitmaps(state), R), "estimate")


@query
def attack_inject_unverified(spark, d):
    """Without witnesses nobody sees the extra bits: the count is whatever the attacker wants."""
    maps = adversary.inject_bits(sketch.bitmaps(sketch.cells(_events(spark, d), ERRORS)), 30)
    return rounded(estimate.estimate(maps, R), "estimate")


@query
def unverified_sum_attack(spark, d):
    """Plain in-network sums: a hostile leaf multiplies its part by ten, and the root cannot tell."""
    e = _events(spark, d).withColumn("leaf", topology.leaf_of(F.col("event_id").cast("string"), 8, 7))
    parts = e.groupBy("leaf").agg(F.count(F.lit(1)).alias("n"))
    return parts.agg(F.sum("n").alias("honest"), F.sum(F.when(F.col("leaf") == 7, 10 * F.col("n")).otherwise(F.col("n"))).alias("reported"))


@query
def spot_check(spark, d):
    """The querier draws three of sixteen parts after the commitments, and finds the lie of a drawn part."""
    e = _events(spark, d).withColumn("cents", F.round(F.col("value") * 100).cast("long"))
    said = baselines.committed(e, ("event_id",), "cents", 16)
    probes = baselines.probed_parts(16, 3, "drawn late")
    said = said.withColumn("total", F.when(F.col("part") == probes[1], F.col("total") + 1).otherwise(F.col("total")))
    return baselines.spot_check(said, e, ("event_id",), "cents", 16, probes)


@query
def benign_rates(spark, d):
    return experiments.benign(spark, d)


@query
def targeted_rates(spark, d):
    return experiments.targeted(spark, d)


@query
def safe_rates(spark, d):
    return experiments.safe(spark, d)


# Measures and the rest ------------------------------------------------------------------------------------------------


@query
def message_budget(spark, d):
    n = spark.range(2, 8).select(F.pow(F.lit(10.0), F.col("id")).cast("long").alias("population"))
    levels = F.log2(F.col("population").cast("double"))
    return rounded(n.select("population", (256 * levels).alias("one_side"), (256 * F.ceil(levels)).cast("double").alias("one_side_ceil"), (512 * levels).alias("both_sides"), (F.col("population") / (256 * levels)).alias("ratio")), "one_side", "both_sides", "ratio")


@query
def message_break_even(spark, d):
    return _one(spark, smooth=round(tolerances.break_even(256), 1), ceiled=tolerances.break_even(256, ceil=True))


@query
def witness_volume(spark, d):
    e = _events(spark, d)
    return metrics.witness_count(sketch.cells(e, ERRORS))


@query
def population_timeline(spark, d):
    days = _events(spark, d).groupBy("user_id").agg(F.min("ts").alias("first"), F.max("ts").alias("last"))
    log = days.select(F.explode(F.array(F.struct(F.to_date("first").alias("ts"), F.lit(1).alias("change")), F.struct(F.date_add(F.to_date("last"), 1).alias("ts"), F.lit(-1).alias("change")))).alias("x")).select("x.ts", "x.change")
    return forensics.population_timeline(log).withColumn("ts", F.unix_date("ts")).withColumnRenamed("ts", "day")


@query
def robust_mean(spark, d):
    return rounded(baselines.robust_mean(_events(spark, d), "value", 0.1), "mean", "trimmed", "median", "winsorised", digits=4)


@query
def native_reference(spark, d):
    return baselines.native_reference(_events(spark, d), "user_id", "value")


@query
def ed25519_witnesses(spark, d):
    """The bits of every instance with signatures that a third party can verify, judged by public keys. Rows only."""
    e, spec = _events(spark, d), _with(ERRORS, scheme="ed25519")
    state = sketch.cells(e, spec)
    given = durable.settle(sketch.sign(sketch.attach(state, e, spec), spec))
    seen = verify.judged(given, registry(e, "event_id"), spec)
    return seen.select("side", "instance", "level", "sensor_id", "sig", F.col("reason").isNull().alias("good"))


def _windows(df: DataFrame) -> DataFrame:
    return rounded(df.withColumn("start_us", F.unix_micros(F.col("start").cast("timestamp"))).drop("start"), "y_hat", "w_hat", "low", "high")


@query
def poll_windowed_hourly(spark, d):
    return _windows(windows.verified_windows(_events(spark, d), ERRORS, "1 hour"))


@query
def poll_sliding(spark, d):
    return _windows(windows.verified_windows(_events(spark, d), ERRORS, "1 day", "12 hours"))


@query
def poll_session(spark, d):
    rows = windows.session_polls(_events(spark, d), "user_id", "event_type = 'error'", "6 hours")
    return rows.select("sensor_id", F.unix_micros(F.col("start").cast("timestamp")).alias("start_us"), "yes", "no")


@query
def corpus_lines_in_benchmark(spark, d):
    """Workload on the corpus: distinct lines of documents that a signed filter over the benchmark's lines holds."""
    lines = lambda t: table(spark, d, t).select(F.explode(F.split("text", "\n")).alias("line")).where("line <> ''").select(F.md5("line").alias("k"))
    return _join_size(lines("documents"), "k", lines("benchmark"), "k")


@query
def pages_with_tables(spark, d):
    return poll.tuple_poll(table(spark, d, "pages"), "html RLIKE '<table|<nav'")


@query
def exact_cardinality_poll(spark, d):
    """Votes with a set number of yes: the records of the least hashes. The bound is found by counts over ever longer prefixes of the
    hashes, 256 rows a round."""
    e = _events(spark, d).select("event_id", F.md5(F.col("event_id").cast("string")).alias("h"))
    want, below, prefix = e.count() // 5, 0, ""
    while len(prefix) < 32:
        step = e.where(F.col("h").startswith(prefix)) if prefix else e
        counts = step.groupBy(F.substring("h", 1, len(prefix) + 2).alias("p")).agg(F.count(F.lit(1)).alias("n"), F.max("h").alias("top")).orderBy("p").collect()
        for r in counts:
            if below + r["n"] >= want:
                break
            below += r["n"]
        prefix, bound = r["p"], r["top"]
        if below + r["n"] == want:
            break
    spec = _with(ERRORS, pred=f"h <= '{bound}'")
    return rounded(estimate.estimate(sketch.bitmaps(sketch.cells(e, spec)), R), "estimate")




# Verification of samples, filters and unary states -------------------------------------------------------------------


def _sample(spark, d, spec: PollSpec = ERRORS):
    e = _events(spark, d)
    at, s = sample.level_sample(e, K, EPS, spec)
    return e, at, durable.settle(sample.signed_items(s, spec, ("event_type", "value")))


def _by_reason(df: DataFrame) -> DataFrame:
    return df.where("reason IS NOT NULL").groupBy("reason").agg(F.count(F.lit(1)).alias("n"))


@query
def sample_verified(spark, d):
    e, at, items = _sample(spark, d)
    return sample.verified_sample(items, registry(e, "event_id"), ERRORS, at, K, EPS, SIGMA)


@query
def sample_verify_forged(spark, d):
    """Items with forged signatures, of other sensors and queries, and moved between levels."""
    e, at, items = _sample(spark, d)
    pick = lambda i: F.pmod(F.col("key64"), F.lit(8)) == i
    w = adversary.forge(adversary.forge(adversary.forge(items, "signature", pick(0)), "sensor", pick(1)), "query", pick(2))
    return _by_reason(sample.judged_items(adversary.move_level(w, pick(3)), registry(e, "event_id"), ERRORS, at))


@query
def sample_verify_duplicates(spark, d):
    """Each item a second time under another name: the record tells."""
    e, at, items = _sample(spark, d)
    twice = items.unionByName(items.withColumn("key64", F.col("key64") + 1))
    return _by_reason(sample.judged_items(twice, registry(e, "event_id"), ERRORS, at))


@query
def sample_verify_replayed(spark, d):
    """Items signed for an older epoch, as they are and renamed to the present one."""
    e, at, items = _sample(spark, d, _with(ERRORS, epoch=0))
    reg = registry(e, "event_id")
    renamed = items.withColumn("epoch", F.lit(1))
    parts = [_by_reason(sample.judged_items(x, reg, ERRORS, at)).withColumn("as", F.lit(name)) for name, x in (("is", items), ("renamed", renamed))]
    return parts[0].unionByName(parts[1])


@query
def sample_raised_verified(spark, d):
    """Items below a cutoff that was raised afterwards do not count, and what is left is too few."""
    e, at, items = _sample(spark, d)
    return sample.verified_sample(items, registry(e, "event_id"), ERRORS, at + 2, K, EPS, SIGMA)


@query
def sample_of_qualifying(spark, d):
    """A random sample of the sensors that satisfy a predicate."""
    at, s = sample.sample_query(_events(spark, d), "event_type = 'error'", K, EPS, ERRORS)
    return s.select("event_id", "level", F.lit(at).alias("cutoff"))


def _filters(spark, d):
    labels = table(spark, d, "labels")
    state = membership.bloom_bits(labels, "doc_id", GOOD.side(), BLOOM_BITS, BLOOM_HASHES)
    return labels, state, membership.bloom_witnesses(labels, "doc_id", GOOD, BLOOM_BITS, BLOOM_HASHES)


def _filter_report(labels, state, given, spec=GOOD):
    report = membership.verify_bits(state, given, "doc_id", registry(labels, "doc_id"), spec, BLOOM_BITS, BLOOM_HASHES)
    return report.groupBy("reason").agg(F.count(F.lit(1)).alias("n"))


@query
def bloom_verify_clean(spark, d):
    return _filter_report(*_filters(spark, d))


@query
def bloom_verify_forged(spark, d):
    """Witnesses with forged signatures, for other bits and of unknown sensors."""
    labels, state, w = _filters(spark, d)
    w = adversary.forge(w, "signature", F.col("bit") % 8 == 0)
    w = adversary.forge(w, "sensor", F.col("bit") % 8 == 1)
    w = w.withColumn("bit", F.when(F.col("bit") % 8 == 2, F.col("bit") + BLOOM_BITS).otherwise(F.col("bit")))
    return _filter_report(labels, state, w)


@query
def bloom_verify_replayed(spark, d):
    """Witnesses of another epoch of the query."""
    labels, state, _ = _filters(spark, d)
    return _filter_report(labels, state, membership.bloom_witnesses(labels, "doc_id", _with(GOOD, epoch=0), BLOOM_BITS, BLOOM_HASHES))


@query
def bloom_verify_swapped(spark, d):
    """Records of the one side as witnesses of the other, signed by their sensors: the predicate tells."""
    labels, state, w = _filters(spark, d)
    swapped = w.withColumn("side", ~F.col("side"))
    return _filter_report(labels, state.withColumn("side", ~F.col("side")), swapped)


@query
def bloom_verify_clear_bits(spark, d):
    """Good witnesses for bits that an aggregator cleared."""
    labels, state, w = _filters(spark, d)
    return _filter_report(labels, state.where("NOT (side AND bit % 5 = 0)"), w)


@query
def poll_unary_verified(spark, d):
    return poll.verified_unary(_events(spark, d), ERRORS)


@query
def poll_unary_forged(spark, d):
    """Sensors whose answers are forged or dropped are named."""
    e = _events(spark, d)
    given = poll.signed_unary(e, ERRORS)
    given = adversary.forge(given, "signature", F.col("sensor_id") % 100 == 0).where("sensor_id % 100 <> 1")
    bits = e.select(ERRORS.side().alias("side"), F.col("event_id").alias("sensor_id"))
    return poll.verify_unary(bits, given, registry(e, "event_id"), ERRORS).groupBy("reason").agg(F.count(F.lit(1)).alias("n"))


@query
def poll_unchecked_complement(spark, d):
    """The ablation: half of the leaves vanish. With the complement check the loss is seen, without it the poll passes."""
    e, (_, cells, _) = _events(spark, d), _tree(spark, d)
    leaf = topology.leaf_of(F.col("event_id").cast("string"), 8, 7)
    left = e.where(~leaf.isin([7, 8, 9, 10]))
    state = durable.settle(sketch.cells(left, ERRORS))
    given = durable.settle(sketch.sign(sketch.attach(state, left, ERRORS), ERRORS))
    parts = []
    for check in (True, False):
        row = poll.verified_poll(e, ERRORS, check_complement=check, maps=sketch.bitmaps(state), given=given)
        parts.append(row.select(F.lit(check).alias("checked"), "rejected", "deflation_ok", (F.col("inflation_ok") & F.coalesce("deflation_ok", F.lit(True))).alias("passes")))
    return parts[0].unionByName(parts[1])


@query
def poll_population_range(spark, d):
    """A poll whose population is known to within a tenth only."""
    e = _events(spark, d)
    n = e.count()
    return rounded(poll.verified_poll(e, ERRORS, population=(n - n // 10, n + n // 10)), "y_hat", "w_hat", "low", "high")


@query
def exemplar_policies(spark, d):
    """Whichever records witness the bits, all of them are good and the sketch is the same. Which they are is left to chance for two of
    the policies, so counts are returned."""
    e, parts = _events(spark, d), []
    for policy in ("min", "random", "first"):
        spec = _with(ERRORS, exemplar=policy)
        state = durable.settle(sketch.cells(e, spec))
        given = sketch.sign(sketch.attach(state, e, spec), spec)
        seen = verify.judged(given, registry(e, "event_id"), spec)
        parts.append(seen.agg(F.lit(policy).alias("policy"), F.count(F.lit(1)).alias("bits"), F.count_if(F.col("reason").isNotNull()).alias("rejected")))
    return functools.reduce(DataFrame.unionByName, parts)


@query
def low_selectivity_toxic(spark, d):
    spec = PollSpec("q8", "doc_id", ("doc_id",), "toxic = 1", eps=0.3, instances=64)
    return poll.poll_with_direct_fallback(table(spark, d, "labels"), spec, 0.7)


# Closed forms ---------------------------------------------------------------------------------------------------------


@query
def tolerance_table(spark, d):
    """Instances, sample targets, rung instances, intervals and space for a grid of tolerances."""
    rows = []
    for eps in (0.05, 0.1, 0.15, 0.25):
        for delta in (0.05, 0.2):
            low, high = tolerances.bounds_sample(20_000, eps, 0.2)
            r_low, r_high = tolerances.bounds_rung(60_000, 15_000, eps, 0.25)
            space = tolerances.compare_space(eps, delta, 0.2, 100_000)
            rows.append((eps, delta, tolerances.instances_for(eps, delta), tolerances.sample_target(eps, delta), tolerances.sample_target(eps, delta, 0.2), tolerances.rung_instances(eps, delta, 0.25, 60_000.0), *(round(x, 4) for x in (low, high, r_low, r_high, space["poll_witnesses"], space["sample_records"]))))
    names = "eps double, delta double, instances long, sample_size long, sample_poll long, rung_instances long, sample_low double, sample_high double, rung_low double, rung_high double, poll_witnesses double, sample_records double"
    return spark.createDataFrame(rows, names)


@query
def relative_errors(spark, d):
    """The estimates of both sides against the exact counts."""
    e = _events(spark, d)
    exact = e.groupBy(ERRORS.side().alias("s")).agg(F.count(F.lit(1)).alias("exact"))
    est = estimate.estimate(sketch.bitmaps(sketch.cells(e, ERRORS)), R)
    both = est.join(exact, F.col("side") == F.col("s"))
    return rounded(both.select("side", "exact", "estimate", (F.abs(F.col("estimate") - F.col("exact")) / F.col("exact")).alias("relative_error")), "estimate", "relative_error")


@query
def estimator_comparison(spark, d):
    """The estimators over numbers of instances, on the same hashes."""
    e, parts = _events(spark, d), []
    truth = e.groupBy(ERRORS.side().alias("s")).agg(F.count(F.lit(1)).alias("exact"))
    for r in (16, 64, 256):
        spec = _with(ERRORS, instances=r)
        state = durable.settle(sketch.cells(e, spec))
        maps = sketch.bitmaps(state)
        for name, est in (("lowest_zero", estimate.estimate(maps, r)), ("small_range", estimate.estimate(maps, r, small_range=True)), ("level_fraction", estimate.level_fraction(state, r, 0.15))):
            parts.append(est.join(truth, F.col("side") == F.col("s")).select(F.lit(r).alias("instances"), F.lit(name).alias("estimator"), "side", (F.abs(F.col("estimate") - F.col("exact")) / F.col("exact")).alias("relative_error")))
    return rounded(functools.reduce(DataFrame.unionByName, parts), "relative_error")


@query
def state_sizes(spark, d):
    """Bytes of the partial states, measured: the unary bitmap, FM bitmaps, witnesses and a sample."""
    e = _events(spark, d)
    unary = poll.unary_bitmap(e, ERRORS).agg(F.sum(F.length("bits")).alias("b"))
    state = durable.settle(sketch.cells(e, ERRORS))
    maps = sketch.bitmaps(state).agg((F.count(F.lit(1)) * 8).alias("b"))
    given = sketch.sign(sketch.attach(state, e, ERRORS), ERRORS)
    weight = F.length("sig") + F.length(F.col("sensor_id").cast("string")) + F.length(F.col("record.event_type")) + F.length(F.col("record.event_id").cast("string"))
    items = sample.signed_items(sample.level_sample(e, K, EPS, ERRORS)[1], ERRORS, ("event_type",))
    parts = (("unary", unary), ("fm", maps), ("fm_witnesses", given.agg(F.sum(weight).alias("b"))), ("sample", items.agg(F.sum(weight).alias("b"))))
    return functools.reduce(DataFrame.unionByName, [p.select(F.lit(n).alias("state"), F.col("b").cast("long").alias("bytes")) for n, p in parts])


@query
def detection_by_attack_size(spark, d):
    """The share of leaves that vanish against whether the complement check sees it, for sixteen salted runs."""
    e, parts = _events(spark, d), []
    runs = e.withColumn("run", F.explode(F.sequence(F.lit(0), F.lit(15))))
    spec = _with(ERRORS, identity=("run", "event_id"))
    place = h60("cut", F.col("event_id").cast("string")) % 16
    state = durable.settle(sketch.cells(runs.withColumn("cut", place.cast("int")), spec, ("run", "cut")))
    n = e.count()
    for lost in (0, 1, 2, 4, 8, 12):
        maps = sketch.bitmaps(state.where(F.col("cut") >= lost), ("run",))
        sums = estimate.estimate(maps, R, ("run", "side")).groupBy("run").agg(F.sum("estimate").alias("sum"))
        parts.append(sums.select("run", F.lit(lost / 16).alias("lost"), (F.col("sum") < (1 - ERRORS.eps) * n).alias("alarm")))
    return metrics.detection_curve(functools.reduce(DataFrame.unionByName, parts), "lost")


@query
def expected_bias_tree(spark, d):
    """The bias that an attacker at a random place of a tree achieves, for a binary and a sixteen-ary one, if she removes all that she
    covers: the yes votes below her node."""
    parts = []
    for fanout, nodes in ((2, 127), (16, 273)):
        shares = topology.coverage_distribution(topology.tree(spark, nodes, fanout), nodes, fanout)
        yes = poll.tuple_poll(_events(spark, d), "event_type = 'error'").select((F.col("yes") / F.col("tuples")).alias("s")).first()["s"]
        bias = shares.select("coverage", (F.col("coverage") * F.lit(yes)).alias("bias"))
        parts.append(topology.expected_bias(shares, bias).withColumn("fanout", F.lit(fanout)))
    return rounded(parts[0].unionByName(parts[1]), "expected_bias", digits=9)


@query
def topology_wide_root(spark, d):
    """A tree of fan-out 16 over the same sensors has the same root."""
    e = _events(spark, d).withColumn("leaf", topology.leaf_of(F.col("event_id").cast("string"), 256, 17))
    cells = sketch.bitmaps(sketch.cells(e, ERRORS, ("leaf",)), ("leaf",))
    return topology.node_states(cells, 16, 2).where("node = 0").select("side", "instance", "bitmap")


@query
def hitter_scores(spark, d):
    e = _events(spark, d)
    at, s = sample.level_sample(e, K, EPS, ERRORS)
    n = e.count()
    found = sample.heavy_hitters(s, at, "event_type", 0.1, n)
    truth = e.groupBy(F.col("event_type").alias("value")).agg(F.count(F.lit(1)).alias("n"))
    return rounded(metrics.hitter_scores(found, truth, 0.1, 0.05, n), "precision", "recall")


SAMPLES = {
    "orders": PollSpec("s1", "o_orderkey", ("o_orderkey",), "true"), "documents": ENGLISH, "events": ERRORS,
}


@query
def sample_sizes(spark, d):
    """Cutoffs and sizes of samples of three relations, for two targets."""
    parts = []
    for name, spec in SAMPLES.items():
        for k in (200, 1000):
            at, s = sample.level_sample(table(spark, d, name), k, EPS, spec)
            parts.append(s.agg(F.lit(name).alias("relation"), F.lit(k).alias("k"), F.lit(at).alias("cutoff"), F.count(F.lit(1)).alias("size"), (F.count(F.lit(1)) <= sample.capacity(k, EPS)).alias("within")))
    return functools.reduce(DataFrame.unionByName, parts)


@query
def sample_quantiles_orders(spark, d):
    return sample.quantiles(sample.level_sample(_orders(spark, d), K, EPS, SAMPLES["orders"])[1], "o_totalprice", [0.1, 0.5, 0.9])


@query
def sample_quantiles_documents(spark, d):
    docs = table(spark, d, "documents").select("doc_id", "n_chars")
    return sample.quantiles(sample.level_sample(docs, K, EPS, ENGLISH)[1], "n_chars", [0.1, 0.5, 0.9])


@query
def sample_hitters_columns(spark, d):
    """Heavy hitters of customers, languages and sources."""
    parts = []
    for name, column, phi in (("orders", "o_custkey", 0.005), ("documents", "lang", 0.1), ("documents", "source", 0.05)):
        df = table(spark, d, name)
        at, s = sample.level_sample(df, K, EPS, SAMPLES[name])
        found = sample.heavy_hitters(s, at, column, phi, df.count())
        parts.append(found.select(F.lit(column).alias("column"), F.col("value").cast("string").alias("value"), "estimate"))
    return functools.reduce(DataFrame.unionByName, parts)


@query
def partial_aggregates(spark, d):
    """Count, sum and average as states that are made, merged over a tree of aggregators and evaluated at its root."""
    import pickle

    e = _events(spark, d).withColumn("cents", F.round(F.col("value") * 100).cast("long"))
    leaf = topology.leaf_of(F.col("event_id").cast("string"), 8, 7)
    made = baselines.PartialAggregate(lambda c: (int(c["cents"].sum()), len(c["cents"])), lambda a, b: (a[0] + b[0], a[1] + b[1]), lambda s: s[0] / s[1])
    state = [pickle.loads(r["state"]) for r in made.run_over(e, ["cents"], leaf, 2, 3).where("node = 0").collect()]
    n, total = sum(s[1] for s in state), sum(s[0] for s in state)
    return rounded(e.agg(F.count(F.lit(1)).alias("n"), F.sum("cents").alias("total"), F.lit(n).cast("long").alias("n_merged"), F.lit(total).cast("long").alias("total_merged"), F.lit(made.evaluated((total, n))).alias("average")), "average")


@query
def classified_alarms(spark, d):
    """What tracing says of an honest run, a deflating node and an inflating node."""
    edges, cells, states = _tree(spark, d)
    own = cells.withColumnRenamed("leaf", "node")
    rows = []
    for name, value in (("honest", F.col("bitmap")), ("cut", F.when((F.col("node") == 0) & F.col("side"), F.col("bitmap").bitwiseAND(F.lit(7).cast("long"))).otherwise(F.col("bitmap"))), ("raised", F.when(F.col("node") == 0, F.col("bitmap").bitwiseOR(F.lit(1 << 40))).otherwise(F.col("bitmap")))):
        said = durable.settle(states.withColumn("bitmap", value))
        rows.append((name, forensics.classify_alarm(forensics.trace_inflation(said, edges, own), forensics.trace_deflation(said, edges, own))))
    return spark.createDataFrame(rows, "run string, verdict string")


@query
def attack_strategies(spark, d):
    """Both strategies on one sketch of events, at full coverage: the count that is left and whether the check passes. Rows only."""
    from .plans import adversary as a

    e = _events(spark, d)
    maps = {(r["side"], r["instance"]): r["bitmap"] for r in sketch.bitmaps(sketch.cells(e, _with(ERRORS, pred="value >= 34.77", instances=64))).collect()}
    import numpy as np

    yes, no = (np.array([maps.get((s, j), 0) for j in range(64)], np.uint64) for s in (True, False))
    n, rows = e.count(), []
    for name, cut in (("honest", yes), ("targeted", a.targeted(yes, n / 10)), ("safe", a.safe(yes, no, 0.3, n))):
        y, w = a.count_of(cut), a.count_of(no)
        rows.append((name, round(float(y), 3), round(float(w), 3), bool(y + w >= 0.7 * n)))
    return spark.createDataFrame(rows, "strategy string, y_hat double, w_hat double, passes boolean")
