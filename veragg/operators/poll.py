"""Predicate polls: exact, unary, sketched and verified."""

from __future__ import annotations

import functools
import itertools
from dataclasses import replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import h60
from ..functions.signing import registry as make_registry
from ..functions.signing import sensor_key
from ..spec import PollSpec, instances_for
from . import estimate, sketch, verify
from .durable import settle


def predicate_poll(df: DataFrame, sensor: str, pred: str, universe: DataFrame | None = None) -> DataFrame:
    """One vote for each sensor: yes if any of its records satisfies pred. yes, no, population. universe (sensor_id) adds
    sensors without records."""
    votes = df.groupBy(F.col(sensor).alias("sensor_id")).agg(F.max(F.coalesce(F.expr(pred), F.lit(False))).alias("vote"))
    if universe is not None:
        votes = universe.select("sensor_id").distinct().join(votes, "sensor_id", "left").withColumn("vote", F.coalesce("vote", F.lit(False)))
    return votes.agg(F.count_if("vote").alias("yes"), F.count_if(~F.col("vote")).alias("no"), F.count(F.lit(1)).alias("population"))


def tuple_poll(df: DataFrame, pred: str) -> DataFrame:
    """How many records satisfy pred."""
    return df.agg(F.count_if(F.coalesce(F.expr(pred), F.lit(False))).alias("yes"), F.count(F.lit(1)).alias("tuples"))


def unary_bitmap(df: DataFrame, spec: PollSpec) -> DataFrame:
    """side, bucket, bits: one bit for each voting sensor, in buckets of 32,768 ids. Exact, and as large as the population."""
    rows = df.select(F.col(spec.sensor).cast("long").alias("id"), spec.side().alias("side"))
    return rows.groupBy("side", F.bitmap_bucket_number("id").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("id")).alias("bits"))


def merge_unary(*states: DataFrame) -> DataFrame:
    rows = states[0]
    for s in states[1:]:
        rows = rows.unionByName(s)
    return rows.groupBy("side", "bucket").agg(F.bitmap_or_agg("bits").alias("bits"))


def unary_poll(df: DataFrame, spec: PollSpec) -> DataFrame:
    """yes, no by counting bits. Each bit is backed by its sensor's signature of the query (see signed_unary)."""
    counts = unary_bitmap(df, spec).withColumn("n", F.bitmap_count("bits"))
    total = lambda side: F.coalesce(F.sum(F.when(F.col("side") == side, F.col("n"))), F.lit(0)).cast("long")
    return counts.agg(total(True).alias("yes"), total(False).alias("no"))


def signed_unary(df: DataFrame, spec: PollSpec) -> DataFrame:
    """side, sensor_id, record, sig: a signature for each bit of the unary state."""
    fields = dict.fromkeys([*spec.identity, *(c for c in df.columns if c in spec.pred)])
    rows = df.select(F.lit(spec.query_id).alias("query_id"), F.lit(spec.epoch).alias("epoch"), spec.side().alias("side"), F.col(spec.sensor).alias("sensor_id"), F.struct(*fields).alias("record"))
    return sketch.sign(rows.dropDuplicates(["side", "sensor_id"]), spec)


def verify_unary(bits: DataFrame, given: DataFrame, registry: DataFrame, spec: PollSpec) -> DataFrame:
    """side, sensor_id, reason: sensors whose bit is set (bits: side, sensor_id) but whose signed answer is missing or rejected, and
    answers for clear bits. The state holds a signature for every sensor."""
    seen = verify.judge(given, registry, spec, [])
    return verify.backed(bits, seen, ("side", "sensor_id"))


def verified_unary(df: DataFrame, spec: PollSpec, registry: DataFrame | None = None) -> DataFrame:
    """One row: yes, no, population, rejected, inflation_ok, deflation_ok: the exact poll, with every answer signed and checked."""
    registry = make_registry(df, spec.sensor, spec.seed) if registry is None else registry
    given = signed_unary(df, spec)
    bits = df.select(spec.side().alias("side"), F.col(spec.sensor).alias("sensor_id")).where("sensor_id IS NOT NULL").distinct()
    bad = verify_unary(bits, given, registry, spec).agg(F.count(F.lit(1)).cast("double").alias("v"))
    counts = unary_poll(df, spec)
    row = _collect_row([("yes", counts, F.col("yes")), ("no", counts, F.col("no")), ("population", registry.agg(F.count_if("active").alias("v")), F.col("v")), ("rejected", bad, F.col("v"))])
    return row.withColumns({"inflation_ok": F.col("rejected") == 0, "deflation_ok": F.col("yes") + F.col("no") >= F.col("population")})


def _collect_row(parts: list[tuple[str, DataFrame, Column]]) -> DataFrame:
    """One row from one-row frames: their values meet in a union and one small aggregate, so nothing is cross-joined."""
    rows = None
    for name, df, value in parts:
        one = df.select(F.lit(name).alias("name"), value.cast("double").alias("value"))
        rows = one if rows is None else rows.unionByName(one)
    return rows.agg(*[F.max(F.when(F.col("name") == name, F.col("value"))).alias(name) for name, _, _ in parts])


def counts_by_side(maps: DataFrame, spec: PollSpec, small_range: bool = False) -> DataFrame:
    return estimate.estimate(maps, spec.instances, ("side",), small_range, spec.mode == "bucketed")


def decided(result: DataFrame, spec: PollSpec) -> DataFrame:
    """Adds the checks and the interval to y_hat, w_hat, population, rejected. Where the population is known within a range only
    (population to population_high), its lower end is checked and its upper end widens the interval."""
    e, n = spec.eps, F.col("population")
    most = F.col("population_high") if "population_high" in result.columns else n
    return result.withColumns({
        "inflation_ok": F.col("rejected") == 0,
        "deflation_ok": F.col("y_hat") + F.col("w_hat") >= (1 - e) * n,
        "low": F.col("y_hat") / (1 + e),
        "high": most - F.col("w_hat") / (1 + e),
    })


def verified_poll(df: DataFrame, spec: PollSpec, registry: DataFrame | None = None, check_complement: bool = True, maps: DataFrame | None = None, given: DataFrame | None = None, population: tuple[float, float] | None = None) -> DataFrame:
    """One row: y_hat, w_hat, population, rejected, inflation_ok, deflation_ok, low, high. population: a range in place of the registry's count. Sketch and complement come from one
    pass; witnesses are chosen, signed and checked. maps and given stand for a state that was handed over (and perhaps
    tampered with). check_complement=False is the ablation without the deflation check."""
    registry = make_registry(df, spec.sensor, spec.seed) if registry is None else registry
    # The merged state is 2 r log N rows at most and is read by every check: it is written once, so the records are hashed once.
    state = settle(sketch.cells(df, spec)) if maps is None or given is None else None
    maps = sketch.bitmaps(state) if maps is None else maps
    given = settle(sketch.sign(sketch.attach(state, df, spec), spec)) if given is None else given
    report = verify.witnesses(maps, given, registry, spec)
    est = counts_by_side(maps, spec)
    side = lambda s: F.coalesce(F.max(F.when(F.col("side") == s, F.col("estimate"))), F.lit(0.0))
    row = _collect_row([
        ("y_hat", est.agg(side(True).alias("v")), F.col("v")),
        ("w_hat", est.agg(side(False).alias("v")), F.col("v")),
        ("population", registry.agg(F.count_if("active").alias("v")), F.col("v")),
        ("rejected", report.agg(F.count(F.lit(1)).alias("v")), F.col("v")),
    ])
    if population is not None:
        row = row.withColumns({"population": F.lit(float(population[0])), "population_high": F.lit(float(population[1]))})
    out = decided(row, spec)
    return out if check_complement else out.withColumn("deflation_ok", F.lit(None).cast("boolean"))


def poll_by(df: DataFrame, spec: PollSpec, by: tuple[str, ...]) -> DataFrame:
    """Estimates only, nothing is verified: by, y_hat, w_hat of a poll for each group, from one pass."""
    return _hats(sketch.bitmaps(sketch.cells(df, spec, by), by), spec, by)


def _hats(maps: DataFrame, spec: PollSpec, by: tuple[str, ...]) -> DataFrame:
    est = estimate.estimate(maps, spec.instances, (*by, "side"), bucketed=spec.mode == "bucketed")
    side = lambda s: F.coalesce(F.max(F.when(F.col("side") == s, F.col("estimate"))), F.lit(0.0))
    return est.groupBy(*by).agg(side(True).alias("y_hat"), side(False).alias("w_hat"))


def group_registry(df: DataFrame, spec: PollSpec, by: tuple[str, ...]) -> DataFrame:
    """sensor_id, key, active and the columns by: which group each registered sensor belongs to."""
    members = df.select(F.col(spec.sensor).alias("sensor_id"), *by).where("sensor_id IS NOT NULL").distinct()
    return members.withColumns({"key": sensor_key(F.col("sensor_id"), spec.seed), "active": F.lit(True)})


def _alike(left: DataFrame, right: DataFrame, by: tuple[str, ...], how: str) -> DataFrame:
    """A join on by, in which null groups are groups."""
    r = right.select(*[F.col(c).alias(f"__{c}") for c in by], *[c for c in right.columns if c not in by])
    return left.join(r, functools.reduce(Column.__and__, [F.col(c).eqNullSafe(F.col(f"__{c}")) for c in by]), how).drop(*[f"__{c}" for c in by])


def grouped_verdicts(state: DataFrame, given: DataFrame, registry: DataFrame, spec: PollSpec, by: tuple[str, ...], own: tuple[str, ...] | None = None, report: DataFrame | None = None) -> DataFrame:
    """by, y_hat, w_hat, population, rejected and the checks, from cells (by, side, instance, level), witnesses and a registry with the
    columns by. Groups that the registry knows and the state lacks stand with zeros, so that their check fails."""
    maps = sketch.bitmaps(state, by)
    report = verify.witnesses(maps, given, registry, spec, by) if report is None else report
    bad = report.groupBy(*by).agg(F.count(F.lit(1)).alias("rejected"))
    sizes = registry.where("active").groupBy(*by).agg(F.countDistinct("sensor_id").alias("population"))
    rows = _alike(_alike(sizes, _hats(maps, spec, by), by, "left"), bad, by, "left")
    rows = rows.withColumns({**{c: F.coalesce(c, F.lit(0.0)) for c in ("y_hat", "w_hat")}, "rejected": F.coalesce("rejected", F.lit(0).cast("long"))})
    return decided(rows, spec)


def verified_poll_by(df: DataFrame, spec: PollSpec, by: tuple[str, ...], registry: DataFrame | None = None, given: DataFrame | None = None) -> DataFrame:
    """A verified poll for each group, all from one pass: witnesses are chosen, signed and checked by group, and each group's counts
    must add up to its registered sensors."""
    registry = group_registry(df, spec, by) if registry is None else registry
    state = settle(sketch.cells(df, spec, by))
    fields = tuple(dict.fromkeys([*spec.identity, *by, *(c for c in df.columns if c in spec.pred)]))
    given = settle(sketch.sign(sketch.attach(state, df, spec, by, fields), spec)) if given is None else given
    return grouped_verdicts(state, given, registry, spec, by)


def poll_sets(df: DataFrame, spec: PollSpec, by: tuple[str, ...], kind: str = "cube", registry: DataFrame | None = None) -> DataFrame:
    """Verified polls over all grouping sets of by (cube) or its prefixes (rollup): by, has_*, y_hat, w_hat, population, rejected and the
    checks. Bits of a coarser group are the OR of those of its parts, and a part's witness backs the coarser bit, too, so the
    records are hashed once, signed for the finest groups and only states are rolled up."""
    registry = group_registry(df, spec, by) if registry is None else registry
    state = settle(sketch.cells(df, spec, by))
    fields = tuple(dict.fromkeys([*spec.identity, *by, *(c for c in df.columns if c in spec.pred)]))
    given = settle(sketch.sign(sketch.attach(state, df, spec, by, fields), spec))
    groups = [c for n in range(len(by) + 1) for c in itertools.combinations(by, n)] if kind == "cube" else [by[:n] for n in range(len(by) + 1)]
    keep = F.explode(F.array(*[F.struct(*[F.lit(c in g).alias(f"keep_{c}") for c in by]) for g in groups]))
    names = (*by, *[f"has_{c}" for c in by])

    def rolled(rows: DataFrame, *rest: str) -> DataFrame:
        rows = rows.withColumn("__g", keep)
        return rows.select(*[F.when(F.col(f"__g.keep_{c}"), F.col(c)).alias(c) for c in by], *[F.col(f"__g.keep_{c}").alias(f"has_{c}") for c in by], *rest)

    sets = rolled(state, "side", "instance", "level", "key64").groupBy(*names, "side", "instance", "level").agg(F.min("key64").alias("key64"))
    # A finest witness that fails counts against every set that rests on it; bits of coarser sets are bits of finest ones.
    report = rolled(verify.witnesses(sketch.bitmaps(state, by), given, registry, spec, by), "side", "instance", "level", "reason").distinct()
    sensors = rolled(registry, "sensor_id", "active").distinct()
    return grouped_verdicts(sets, given, sensors, spec, names, report=report)


def fused_cells(df: DataFrame, specs: list[PollSpec]) -> DataFrame:
    """query_id, side, instance, level, key64 of many polls over one relation in one scan. The specs share sensor, identity and hashes, so
    each record is hashed once and its bit is set for every (query, answer) of it."""
    first = specs[0]
    if any((s.sensor, s.identity, s.instances, s.family, s.mode, s.epoch, s.seed, s.scheme) != (first.sensor, first.identity, first.instances, first.family, first.mode, first.epoch, first.seed, first.scheme) for s in specs):
        raise ValueError("fused polls share sensor, identity, hashes and signatures")
    key = sketch.canon(*first.identity)
    answers = F.array(*[F.struct(F.lit(s.query_id).alias("query_id"), s.side().alias("side")) for s in specs])
    rows = sketch.positions(df.select(key.alias("key"), h60("id", key).alias("key64"), answers.alias("answers")), first)
    # Answers meet in the key of the aggregate only after records collapsed to one row for each bit and answer list.
    bits = rows.groupBy("answers", "instance", "level").agg(F.min("key64").alias("key64"))
    return bits.select(F.explode("answers").alias("a"), "instance", "level", "key64").groupBy(F.col("a.query_id").alias("query_id"), F.col("a.side").alias("side"), "instance", "level").agg(F.min("key64").alias("key64"))


def fused_polls(df: DataFrame, specs: list[PollSpec], registry: DataFrame | None = None) -> DataFrame:
    """Many verified polls over one relation in one scan: query_id, y_hat, w_hat, population, rejected and the checks. The survivors of
    all polls are joined back to their records at once; each is signed and judged for its own query."""
    first = specs[0]
    registry = make_registry(df, first.sensor, first.seed) if registry is None else registry
    state = settle(fused_cells(df, specs))
    wide = replace(first, pred=" AND ".join(s.pred for s in specs))
    attached = sketch.attach(state.withColumnRenamed("query_id", "__query"), df, wide, ("__query",))
    held = settle(attached.drop("query_id").withColumnRenamed("__query", "query_id"))
    rows = []
    for s in specs:
        given = sketch.sign(held.where(F.col("query_id") == s.query_id), s)
        maps = sketch.bitmaps(state.where(F.col("query_id") == s.query_id))
        bad = verify.witnesses(maps, given, registry, s).agg(F.count(F.lit(1)).alias("rejected"))
        rows.append(bad.select(F.lit(s.query_id).alias("query_id"), "rejected"))
    bad = functools.reduce(DataFrame.unionByName, rows)
    hats = _hats(sketch.bitmaps(state, ("query_id",)), first, ("query_id",))
    n = registry.where("active").count()
    eps = F.element_at(F.create_map(*[x for s in specs for x in (F.lit(s.query_id), F.lit(s.eps))]), F.col("query_id"))
    out = bad.join(hats, "query_id", "left").withColumns({"population": F.lit(n).cast("long"), **{c: F.coalesce(c, F.lit(0.0)) for c in ("y_hat", "w_hat")}})
    return out.withColumns({"inflation_ok": F.col("rejected") == 0, "deflation_ok": F.col("y_hat") + F.col("w_hat") >= (1 - eps) * F.col("population")})


def poll_with_direct_fallback(df: DataFrame, spec: PollSpec, threshold: float = 0.9, registry: DataFrame | None = None) -> DataFrame:
    """yes, rejected, exact: the verified sketch's count, or, where the complement's estimate is at least threshold of the population,
    the exact count of yes-sensors asked directly, past all aggregators; each signs its answer and each signature is checked.
    Which plan runs is decided on one number."""
    registry = make_registry(df, spec.sensor, spec.seed) if registry is None else registry
    sketched = verified_poll(df, spec, registry).first()
    if sketched["w_hat"] < threshold * sketched["population"]:
        return df.sparkSession.range(1).select(F.lit(float(sketched["y_hat"])).alias("yes"), F.lit(int(sketched["rejected"])).cast("long").alias("rejected"), F.lit(False).alias("exact"))
    fields = dict.fromkeys([*spec.identity, *(c for c in df.columns if c in spec.pred)])
    asked = df.where(spec.side()).dropDuplicates(list(spec.identity)).select(F.lit(spec.query_id).alias("query_id"), F.lit(spec.epoch).alias("epoch"), F.lit(True).alias("side"), F.col(spec.sensor).alias("sensor_id"), F.struct(*fields).alias("record"))
    seen = verify.judge(sketch.sign(asked, spec), registry, spec, [])
    return seen.agg(F.count_if(F.col("reason").isNull()).cast("double").alias("yes"), F.count_if(F.col("reason").isNotNull()).alias("rejected"), F.lit(True).alias("exact"))


def tolerance_instances(spec: PollSpec, const: float = 1.0) -> int:
    return instances_for(spec.eps, spec.delta, const)
