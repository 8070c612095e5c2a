"""Signed Bloom filters, their complements, and sizes of joins."""

from __future__ import annotations

import functools
import math
from dataclasses import replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import bit_at, h60
from ..functions.signing import registry as make_registry
from ..spec import PollSpec
from . import poll, sketch, verify
from .durable import settle


def bloom_size(n: int, rate: float) -> tuple[int, int]:
    """Bits (a multiple of 64) and hashes for n values at a false-positive rate."""
    bits = max(64, math.ceil(-n * math.log(rate) / math.log(2) ** 2 / 64) * 64)
    return bits, max(1, round(bits / max(1, n) * math.log(2)))


def bloom_fpr(bits: int, n: int, hashes: int) -> float:
    return (1 - math.exp(-hashes * n / bits)) ** hashes


def bit_places(key: Column, bits: int, hashes: int) -> Column:
    kind = "int" if bits < 1 << 31 else "long"
    return F.transform(F.sequence(F.lit(0), F.lit(hashes - 1)), lambda i: (h60(F.concat(F.lit("b"), i.cast("string")), key) % bits).cast(kind))


def bloom_bits(df: DataFrame, key: str, side: Column, bits: int, hashes: int) -> DataFrame:
    """side, bit, key64: the set bits of both filters, that of the qualifying ids and that of the others, each with its
    least exemplar. Partial aggregates send no more rows than bits."""
    text = F.col(key).cast("string")
    known = sketch.spread(df.where(F.col(key).isNotNull()).select(key, side.alias("side")), hashes)
    rows = known.select("side", h60("id", text).alias("key64"), F.explode(bit_places(text, bits, hashes)).alias("bit"))
    return rows.groupBy("side", "bit").agg(F.min("key64").alias("key64"))


def merge_bits(*states: DataFrame) -> DataFrame:
    rows = states[0]
    for s in states[1:]:
        rows = rows.unionByName(s)
    return rows.groupBy("side", "bit").agg(F.min("key64").alias("key64"))


def bloom_witnesses(df: DataFrame, key: str, spec: PollSpec, bits: int, hashes: int, state: DataFrame | None = None) -> DataFrame:
    """The set bits with signed witnesses: query_id, epoch, side, bit, sensor_id, record, sig. The record holds what the predicate
    reads, so that the side of a bit can be checked."""
    held = backing(df, key, spec, bits, hashes, state)
    return held.select("query_id", "epoch", "side", F.explode("__bits").alias("bit"), "sensor_id", "record", "sig")


def backing(df: DataFrame, key: str, spec: PollSpec, bits: int, hashes: int, state: DataFrame | None = None) -> DataFrame:
    """bloom_witnesses with one row for each record: query_id, epoch, side, sensor_id, record, sig and __bits, all bits that it backs. A
    record backs `hashes` bits at most."""
    state = bloom_bits(df, key, spec.side(), bits, hashes) if state is None else state
    text = F.col(key).cast("string")
    fields = dict.fromkeys([*spec.identity, key, *(c for c in df.columns if c in spec.pred)])
    payload = df.select(h60("id", text).alias("k"), spec.side().alias("s"), F.col(spec.sensor).alias("sensor_id"), F.struct(*fields).alias("record")).dropDuplicates(["k", "s"])
    # A record signs once, however many bits it backs.
    signed = sketch.sign(payload.withColumns({"query_id": F.lit(spec.query_id), "epoch": F.lit(spec.epoch)}), spec)
    rows = state.groupBy("key64", "side").agg(F.collect_list("bit").alias("__bits")).join(signed, (F.col("key64") == F.col("k")) & (F.col("side") == F.col("s")))
    return rows.select("query_id", "epoch", "side", "sensor_id", "record", "sig", "__bits")


def verify_bits(state: DataFrame, witnesses: DataFrame, key: str, registry: DataFrame, spec: PollSpec, bits: int, hashes: int) -> DataFrame:
    """side, bit, reason: bits that no good witness backs, witnesses that are rejected, and witnesses for clear bits. Places, side,
    query, epoch, sensor and signature are all checked against the record. witnesses: one row a bit, or one a record (see backing)."""
    # A record backs several bits; it is judged once for all of them.
    own = [c for c in witnesses.columns if c != "bit"]
    once = witnesses if "__bits" in own else witnesses.groupBy(*own).agg(F.collect_set("bit").alias("__bits"))
    judged = verify.judge(once, registry, spec, [])
    places = bit_places(F.col(f"record.`{key}`").cast("string"), bits, hashes)
    rows = judged.select("side", "reason", places.alias("__places"), F.explode("__bits").alias("bit"))
    first = F.col("reason").isin("wrong_query", "unknown_sensor")
    misplaced = ~F.coalesce(F.array_contains("__places", F.col("bit")), F.lit(False))
    seen = rows.select("side", "bit", F.when(first, F.col("reason")).when(misplaced, "wrong_bit").otherwise(F.col("reason")).alias("reason"))
    return verify.backed(state, seen, ("side", "bit"))


def min_cover(df: DataFrame, key: str, side: Column, bits: int, hashes: int) -> DataFrame:
    """side, key, covers: a smaller list of witnesses in which one may back several bits. Rounds of local choice: each bit
    votes for the id that covers most open bits, ties to the least; chosen ids close their bits. The state is no larger than
    the filter times its hashes."""
    state = bloom_bits(df, key, side, bits, hashes).select("side", "bit")
    text = F.col(key).cast("string")
    sets = df.select(side.alias("side"), text.alias("key"), F.explode(F.array_distinct(bit_places(text, bits, hashes))).alias("bit")).distinct()
    open_ = settle(sets.join(state, ["side", "bit"], "left_semi"))
    chosen = None
    for _ in range(64):
        gain = open_.groupBy("side", "key").agg(F.count(F.lit(1)).alias("covers"))
        rated = open_.join(gain, ["side", "key"])
        best = rated.groupBy("side", "bit").agg(F.min(F.struct((-F.col("covers")).alias("c"), "key")).alias("b")).select("side", F.col("b.key").alias("key"), (-F.col("b.c")).alias("covers")).distinct()
        # Only the best of each round go in, so that later choices see what they closed.
        top = best.groupBy("side").agg(F.max("covers").alias("m"))
        picked = settle(best.join(top, "side").where("covers >= m OR covers = 1").select("side", "key", "covers"))
        chosen = picked if chosen is None else chosen.unionByName(picked)
        closed = open_.join(picked.select("side", "key"), ["side", "key"], "left_semi").select("side", "bit").distinct()
        open_ = settle(open_.join(closed, ["side", "bit"], "left_anti"))
        if open_.isEmpty():
            return chosen
    raise RuntimeError("the cover did not close")


#: Bytes of both filters of a query that every task may hold.
FILTER_BYTES = 64 << 20


def packed_words(state: DataFrame, bits: int) -> DataFrame:
    """One row: __yes, __no: the filters as arrays of 64-bit words, written once. Words are made before they are gathered, so the row is
    all that meets."""
    one = F.call_function("shiftleft", F.lit(1).cast("long"), (F.col("bit") % 64).cast("int"))
    words = state.groupBy("side", F.floor(F.col("bit") / 64).cast("int").alias("w")).agg(F.bit_or(one).alias("bits"))
    size = -(-bits // 64)
    dense = state.sparkSession.range(size).select(F.col("id").cast("int").alias("w"))
    by_word = words.groupBy("w").agg(F.bit_or(F.when(F.col("side"), F.col("bits")).otherwise(F.lit(0).cast("long"))).alias("y"), F.bit_or(F.when(F.col("side"), F.lit(0).cast("long")).otherwise(F.col("bits"))).alias("n"))
    rows = dense.join(by_word, "w", "left").select("w", F.coalesce("y", F.lit(0).cast("long")).alias("y"), F.coalesce("n", F.lit(0).cast("long")).alias("n"))
    gathered = rows.agg(F.sort_array(F.collect_list(F.struct("w", "y", "n"))).alias("all"))
    return settle(gathered.select(F.lit(0).alias("__same"), F.col("all.y").alias("__yes"), F.col("all.n").alias("__no")))


def fits(bits: int) -> bool:
    """Whether both filters may be held by every task."""
    return bits <= FILTER_BYTES * 4


def hits(ids: DataFrame, key: str, state: DataFrame, bits: int, hashes: int, words: DataFrame | None = None) -> DataFrame:
    """key, in_yes, in_no: which filter holds all bits of each distinct id. Filters of at most FILTER_BYTES are packed into words (or given
    so), sent to all tasks and tested where the ids are; for larger ones, bits are joined by number, so neither has to fit a task."""
    text = F.col(key).cast("string")
    known = sketch.spread(ids.where(F.col(key).isNotNull()).select(key).distinct(), hashes)
    if fits(bits):
        words = packed_words(state, bits) if words is None else words
        rows = known.withColumn("__to", F.pmod(F.xxhash64(key), F.lit(1)).cast("int")).join(F.broadcast(words), F.col("__to") == F.col("__same"))
        places = [F.pmod(h60(f"b{i}", text), F.lit(bits)) for i in range(hashes)]

        def holds(which: str) -> Column:
            held = [bit_at(F.get(F.col(which), F.call_function("div", p, F.lit(64)).cast("int")), p % 64) == 1 for p in places]
            return F.coalesce(functools.reduce(Column.__and__, held), F.lit(False))

        return rows.select(key, holds("__yes").alias("in_yes"), holds("__no").alias("in_no"))
    sides = state.groupBy("bit").agg(F.max("side").alias("__y"), F.max(~F.col("side")).alias("__n"))
    rows = known.withColumn("bit", F.explode(bit_places(text, bits, hashes))).join(sides, "bit", "left")
    return rows.groupBy(key).agg(F.every(F.coalesce("__y", F.lit(False))).alias("in_yes"), F.every(F.coalesce("__n", F.lit(False))).alias("in_no"))


def membership_check(ids: DataFrame, key: str, state: DataFrame, bits: int, hashes: int, words: DataFrame | None = None) -> DataFrame:
    """The known ids that neither filter holds: each one shows that bits were suppressed."""
    return hits(ids, key, state, bits, hashes, words).where(~F.col("in_yes") & ~F.col("in_no")).select(key)


def key_sides(right: DataFrame, right_key: str, pred: str | None = None) -> DataFrame:
    """__id, side for each known id of right: whether any of its records satisfies pred."""
    side = F.lit(True) if pred is None else F.max(F.coalesce(F.expr(pred), F.lit(False)))
    rows = right.where(F.col(right_key).isNotNull()).groupBy(F.col(right_key).alias("__id"))
    return rows.agg(side.alias("side")) if pred is not None else rows.agg(F.count(F.lit(1)).alias("__n")).select("__id", side.alias("side"))


def verified_filter(sides: DataFrame, query_id: str, bits: int, hashes: int, seed: str = "veragg", state: DataFrame | None = None) -> tuple[DataFrame, DataFrame | None, DataFrame]:
    """The filters (side, bit, key64; and in words, where they are small) over the ids of sides (__id, side) and one row with what is wrong with them: rejected bits and
    witnesses, and known ids that neither filter holds, which shows suppression. state stands for filters that were handed over."""
    spec = PollSpec(query_id, "__id", ("__id",), "side", seed=seed)
    honest = settle(bloom_bits(sides, "__id", F.col("side"), bits, hashes))
    state = honest if state is None else state
    given = settle(backing(sides, "__id", spec, bits, hashes, honest))
    report = verify_bits(state, given, "__id", make_registry(sides, "__id", seed), spec, bits, hashes)
    bad = report.agg(F.count(F.lit(1)).alias("n")).select(F.lit("filter_rejected").alias("what"), "n")
    words = packed_words(state, bits) if fits(bits) else None
    lost = membership_check(sides.select("__id"), "__id", state, bits, hashes, words).agg(F.count(F.lit(1)).alias("n")).select(F.lit("filter_lost").alias("what"), "n")
    of = lambda name: F.max(F.when(F.col("what") == name, F.col("n")))
    return state, words, bad.unionByName(lost).agg(of("filter_rejected").alias("filter_rejected"), of("filter_lost").alias("filter_lost"))


def join_size(left: DataFrame, left_key: str, right: DataFrame, right_key: str, spec: PollSpec, bits: int, hashes: int, anti: bool = False, distinct: bool = True, pred: str | None = None, state: DataFrame | None = None) -> DataFrame:
    """One row: y_hat, w_hat, population, rejected, the checks of the poll, filter_hits, filter_rejected, filter_lost and ok: the size of
    left's semi-join (or anti-join) with the records of right that satisfy pred. First a signed filter over right's ids, with its
    complement, whose witnesses are verified and whose known ids must all be held; then a verified poll over left with "the
    filter holds my key" as predicate, which the sensors sign and which is tested again on every witness. distinct counts values
    of left_key (an intersection); otherwise records of spec.identity are counted."""
    sides = settle(key_sides(right, right_key, pred))
    state, words, checked = verified_filter(sides, f"{spec.query_id}-filter", bits, hashes, spec.seed, state)
    found = hits(left, left_key, state, bits, hashes, words).select(F.col(left_key).alias("__k"), (~F.col("in_yes") if anti else F.col("in_yes")).alias("__hit"))
    if distinct:
        voters = settle(found.withColumnRenamed("__k", left_key))
        poll_spec = replace(spec, sensor=left_key, identity=(left_key,), pred="__hit")
    else:
        own = left.select(*dict.fromkeys([*spec.identity, left_key]))
        voters = settle(own.join(found, F.col(left_key) == F.col("__k"), "left").drop("__k").withColumn("__hit", F.coalesce("__hit", F.lit(anti))))
        poll_spec = replace(spec, pred="__hit")
    registry = make_registry(voters, poll_spec.sensor, spec.seed)
    cells = settle(sketch.cells(voters, poll_spec))
    given = settle(sketch.sign(sketch.attach(cells, voters, poll_spec, fields=tuple(dict.fromkeys([*poll_spec.identity, left_key, "__hit"]))), poll_spec))
    # The filter is public, so what a witness says of its key is tested again.
    said = given.select(F.col(f"record.`{left_key}`").alias("__key"), F.col("record.__hit").alias("__said")).distinct()
    again = hits(said.select("__key"), "__key", state, bits, hashes, words).select(F.col("__key").alias("__same"), (~F.col("in_yes") if anti else F.col("in_yes")).alias("__true"))
    lies = said.join(again, F.col("__key") == F.col("__same"), "left").where(F.col("__said") != F.coalesce("__true", F.lit(anti)))
    size = F.count(F.lit(1)) if distinct else F.countDistinct(*spec.identity)
    row = poll.verified_poll(voters, poll_spec, registry, maps=sketch.bitmaps(cells), given=given, population=None)
    exact = voters.agg(F.count_if("__hit").alias("filter_hits"), size.cast("double").alias("population_hat"))
    one = [row.drop("population"), exact, checked, lies.agg(F.count(F.lit(1)).alias("lies"))]
    out = one[0]
    for i, r in enumerate(one[1:]):  # one-row frames
        out = out.withColumn("__one", F.lit(1)).join(r.withColumn(f"__one_{i}", F.lit(1)), F.col("__one") == F.col(f"__one_{i}")).drop("__one", f"__one_{i}")
    out = out.withColumnRenamed("population_hat", "population")
    e, n = spec.eps, F.col("population")
    out = out.withColumns({"rejected": F.col("rejected") + F.col("lies"), "deflation_ok": F.col("y_hat") + F.col("w_hat") >= (1 - e) * n, "high": n - F.col("w_hat") / (1 + e)}).drop("lies")
    out = out.withColumn("inflation_ok", F.col("rejected") == 0)
    return out.withColumn("ok", F.col("inflation_ok") & F.col("deflation_ok") & (F.col("filter_rejected") == 0) & (F.col("filter_lost") == 0))


def exact_join_sizes(left: DataFrame, left_key: str, right: DataFrame, right_key: str) -> DataFrame:
    """semi, anti: the sizes over distinct values."""
    a = left.select(F.col(left_key).alias("k")).where("k IS NOT NULL").distinct()
    b = right.select(F.col(right_key).alias("k2"), F.lit(True).alias("hit")).where("k2 IS NOT NULL").distinct()
    return a.join(b, F.col("k") == F.col("k2"), "left").agg(F.count_if(F.col("hit").isNotNull()).alias("semi"), F.count_if(F.col("hit").isNull()).alias("anti"))


def measured_fpr(outside: DataFrame, key: str, state: DataFrame, bits: int, hashes: int) -> DataFrame:
    """rate at which ids that are in neither set hit the yes filter."""
    return hits(outside, key, state, bits, hashes).agg(F.avg(F.col("in_yes").cast("double")).alias("rate"))
