"""Counts, sums and averages over sensors with many records: a ladder of nested polls."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import h60, hash_text, lowest_zero, one_bit, text_level
from ..functions.signing import registry as make_registry
from ..spec import PollSpec
from . import sketch, verify
from .durable import settle
from .estimate import lowest_zero_estimate


@dataclass(frozen=True)
class Ladder:
    """Rung k stands for sensors of at least (1 + theta)^k. Rungs with the same whole threshold are one poll."""

    theta: float
    top: int  # the largest value that can occur

    @property
    def weights(self) -> list[float]:
        out, w = [], 1.0
        while w <= self.top * (1 + 1e-12):
            out.append(w)
            w *= 1 + self.theta
        return out or [1.0]

    def threshold(self, k: int) -> int:
        return math.ceil((1 + self.theta) ** k - 1e-9)

    @property
    def polls(self) -> list[int]:
        """Distinct thresholds of rungs 0 .. K+1, in order."""
        return sorted({self.threshold(k) for k in range(len(self.weights) + 1)})

    @property
    def poll_of(self) -> list[int]:
        """For each rung 0 .. K+1 its place among the polls."""
        place = {t: i for i, t in enumerate(self.polls)}
        return [place[self.threshold(k)] for k in range(len(self.weights) + 1)]

    @property
    def poll_weights(self) -> list[float]:
        """What a sensor gains on reaching each poll; the sum over the polls that it reaches is its quantised value."""
        gains = [0.0] * len(self.polls)
        before = 0.0
        for k, w in enumerate(self.weights):
            gains[self.poll_of[k]] += w - before
            before = w
        return gains


def sensor_values(df: DataFrame, sensor: str, value=None, pred: str | None = None, universe: DataFrame | None = None) -> DataFrame:
    """sensor_id, n: records (or the sum of value) of each sensor that satisfy pred; sensors of universe (sensor_id) without
    any have 0. The one large shuffle of a ladder, with partial sums before it."""
    rows = df if pred is None else df.where(F.coalesce(F.expr(pred), F.lit(False)))
    amount = F.count(F.lit(1)) if value is None else F.sum(value)
    sums = rows.groupBy(F.col(sensor).alias("sensor_id")).agg(amount.cast("long").alias("n"))
    if universe is None:
        return sums
    return universe.select("sensor_id").distinct().join(sums, "sensor_id", "left").withColumn("n", F.coalesce("n", F.lit(0).cast("long")))


def ladder_for(values: DataFrame, theta: float) -> Ladder:
    return Ladder(theta, max(1, int(values.agg(F.max("n").alias("m")).first()["m"] or 1)))


def rung_counts_exact(values: DataFrame, ladder: Ladder) -> DataFrame:
    """rung, threshold, u: how many sensors reach each rung."""
    steps = F.array(*[F.struct(F.lit(k).alias("rung"), F.lit(ladder.threshold(k)).cast("long").alias("threshold")) for k in range(len(ladder.weights) + 1)])
    rows = values.select("n", F.explode(steps).alias("s")).select("s.rung", "s.threshold", (F.col("n") >= F.col("s.threshold")).cast("long").alias("in"))
    return rows.groupBy("rung", "threshold").agg(F.sum("in").alias("u"))


def quantised_total(values: DataFrame, ladder: Ladder) -> DataFrame:
    """total, quantised: each value rounded down to a power of 1 + theta, so never above the total."""
    counts = rung_counts_exact(values, ladder)
    nxt = F.coalesce(F.lead("u").over(Window.orderBy("rung")), F.lit(0))
    part = counts.select(((F.col("u") - nxt) * F.pow(F.lit(1 + ladder.theta), F.col("rung"))).alias("part"))
    return part.agg(F.sum("part").alias("quantised"))


def rung_bitmaps(values: DataFrame, ladder: Ladder, instances: int, salt: str = "") -> DataFrame:
    """poll, side, instance, bitmap of all polls in one pass: a sensor says yes on each poll that it reaches and no on the
    first that it does not; it is a member of no later one. On the first poll all sensors are members."""
    t = F.array(*[F.lit(x).cast("long") for x in ladder.polls])
    reached = F.size(F.filter(t, lambda x: x <= F.col("n")))
    said = F.transform(F.sequence(F.lit(0), F.least(reached, F.lit(len(ladder.polls) - 1))), lambda i: F.struct(i.alias("poll"), (i < reached).alias("side")))
    # Counts come from a shuffle that AQE may have packed into few tasks; what follows is hundreds of hashes a row.
    even = values.repartition(max(values.sparkSession.sparkContext.defaultParallelism, int(values.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
    rows = even.select("sensor_id", said.alias("said")).select("sensor_id", F.explode("said").alias("s")).select("sensor_id", "s.poll", "s.side")
    rows = rows.withColumn("instance", F.explode(F.sequence(F.lit(0), F.lit(instances - 1))))
    key = F.concat_ws("|", F.lit(salt), "poll", "sensor_id")
    rows = rows.withColumn("level", text_level(hash_text(F.col("instance"), key)))
    return rows.groupBy("poll", "side", "instance").agg(F.bit_or(one_bit(F.col("level"))).alias("bitmap"))


def rung_estimates(maps: DataFrame, ladder: Ladder, instances: int, small_range: bool = True) -> DataFrame:
    """poll, threshold, u_hat, w_hat for each poll, absent sides as 0."""
    sums = maps.groupBy("poll", "side").agg(F.sum(lowest_zero(F.col("bitmap"))).alias("sum_r"))
    est = sums.withColumn("e", lowest_zero_estimate(F.col("sum_r"), instances, small_range))
    hats = est.groupBy("poll").agg(*[F.coalesce(F.max(F.when(F.col("side") == s, F.col("e"))), F.lit(0.0)).alias(name) for s, name in ((True, "u_hat"), (False, "w_hat"))])
    t = F.array(*[F.lit(x).cast("long") for x in ladder.polls])
    return hats.withColumn("threshold", F.get(t, F.col("poll")))


def rung_checks(estimates: DataFrame, population: int | float, eps: float) -> DataFrame:
    """estimates with prev_hat and ok: both sides must add up to the poll before, the first to the population."""
    prev = F.coalesce(F.lag("u_hat").over(Window.orderBy("poll")), F.lit(float(population)))
    return estimates.withColumn("prev_hat", prev).withColumn("ok", F.col("u_hat") + F.col("w_hat") >= (1 - eps) * F.col("prev_hat"))


def rung_total(estimates: DataFrame, ladder: Ladder) -> DataFrame:
    """total_hat, up to the first poll that nobody reaches."""
    gains = F.array(*[F.lit(g) for g in ladder.poll_weights])
    first_zero = F.coalesce(F.min(F.when(F.col("u_hat") == 0, F.col("poll"))).over(Window.partitionBy(F.lit(1))), F.lit(len(ladder.polls)))
    part = F.when(F.col("poll") < first_zero, F.col("u_hat") * F.get(gains, F.col("poll")))
    return estimates.select(part.alias("part")).agg(F.coalesce(F.sum("part"), F.lit(0.0)).alias("total_hat"))


def rung_count(values: DataFrame, theta: float, eps: float, instances: int, population: int, salt: str = "") -> tuple[DataFrame, DataFrame]:
    """The checked rungs, and one row with the total and whether all checks passed."""
    ladder = ladder_for(values, theta)
    est = rung_estimates(rung_bitmaps(values, ladder, instances, salt), ladder, instances)
    return rung_checks(est, population, eps), rung_total(est, ladder)


def signed_parts(df: DataFrame, sensor: str, value) -> tuple[DataFrame, DataFrame]:
    """For values of either sign: the ladders of the positive and of the negative parts."""
    plus = sensor_values(df, sensor, F.greatest(value, F.lit(0)))
    minus = sensor_values(df, sensor, F.greatest(-value, F.lit(0)))
    return plus, minus


def interval_ratio(top: tuple[float, float], bottom: tuple[float, float]) -> tuple[float, float]:
    """Bounds of a quotient of positive intervals, as for an average from a sum and a count."""
    return top[0] / bottom[1], top[1] / bottom[0] if bottom[0] > 0 else math.inf


# Signed ladders -------------------------------------------------------------------------------------------------------


@dataclass(frozen=True)
class LadderSpec:
    """A total over sensors with many records, by signed ladders. amounts: names of ladders and the SQL of a record's amount, a whole
    number that is not negative. theta: ratio of the rungs; the rest as for a poll."""

    query_id: str
    sensor: str
    amounts: tuple[tuple[str, str], ...]
    theta: float = 0.5
    eps: float = 0.5
    instances: int = 16
    epoch: int = 1
    seed: str = "veragg"
    scheme: str = "hmac"
    mode: str = "exploded"

    def signer(self) -> PollSpec:
        """How the sensors sign: their name, the ladder and their value on it."""
        return PollSpec(self.query_id, "sensor_id", ("sensor_id",), "true", epoch=self.epoch, seed=self.seed, scheme=self.scheme)


def ladder_values(df: DataFrame, spec: LadderSpec, universe: DataFrame | None = None) -> DataFrame:
    """ladder, sensor_id, n: what each sensor has on each ladder. All ladders come from one shuffle, with partial sums before it."""
    sums = df.groupBy(F.col(spec.sensor).alias("sensor_id")).agg(*[F.coalesce(F.sum(F.expr(e)), F.lit(0)).cast("long").alias(f"a{i}") for i, (_, e) in enumerate(spec.amounts)])
    if universe is not None:
        sums = universe.select("sensor_id").distinct().join(sums, "sensor_id", "left")
    cells = F.array(*[F.struct(F.lit(name).alias("ladder"), F.coalesce(F.col(f"a{i}"), F.lit(0).cast("long")).alias("n")) for i, (name, _) in enumerate(spec.amounts)])
    return sums.where("sensor_id IS NOT NULL").select("sensor_id", F.explode(cells).alias("c")).select("c.ladder", "sensor_id", "c.n")


def _rung_key() -> Column:
    return F.concat_ws("|", "ladder", "poll", "sensor_id")


def _rung_place(spec: LadderSpec, key: Column) -> tuple[Column, Column]:
    """Instance (None: every one) and level of a key."""
    if spec.mode == "bucketed":
        return sketch.bucket_of(key, spec.instances)
    return None, text_level(hash_text(F.col("instance"), key))


def rung_cells(values: DataFrame, ladder: Ladder, spec: LadderSpec) -> DataFrame:
    """ladder, poll, side, instance, level, key64 of all polls of all ladders in one pass: a sensor says yes on each poll that it
    reaches and no on the first that it does not. Bucketed mode hashes each answer once in place of once for each instance."""
    t = F.array(*[F.lit(x).cast("long") for x in ladder.polls])
    reached = F.size(F.filter(t, lambda x: x <= F.col("n")))
    said = F.transform(F.sequence(F.lit(0), F.least(reached, F.lit(len(ladder.polls) - 1))), lambda i: F.struct(i.alias("poll"), (i < reached).alias("side")))
    rows = sketch.spread(values, spec.instances * 4).select("ladder", "sensor_id", F.explode(said).alias("s")).select("ladder", "sensor_id", "s.poll", "s.side")
    rows = rows.withColumn("key64", h60("id", F.col("sensor_id").cast("string")))
    if spec.mode == "bucketed":
        instance, level = _rung_place(spec, _rung_key())
        rows = rows.withColumns({"instance": instance, "level": level})
    else:
        rows = rows.withColumn("instance", F.explode(F.sequence(F.lit(0), F.lit(spec.instances - 1))))
        rows = rows.withColumn("level", _rung_place(spec, _rung_key())[1])
    return rows.groupBy("ladder", "poll", "side", "instance", "level").agg(F.min("key64").alias("key64"))


def rung_witnesses(cells: DataFrame, values: DataFrame, spec: LadderSpec) -> DataFrame:
    """The set bits with signed witnesses. The sensor signs its name, the ladder and its value; only survivors are joined back."""
    chosen = F.broadcast(cells.select("key64").distinct())  # polls x sides x levels x instances at most, whatever the sensors are
    kept = values.withColumn("key64", h60("id", F.col("sensor_id").cast("string"))).join(chosen, "key64", "left_semi")
    kept = kept.select(F.col("key64").alias("k"), F.col("ladder").alias("l"), "sensor_id", F.struct("sensor_id", F.col("ladder").alias("of"), "n").alias("record"))
    rows = cells.join(kept, (F.col("key64") == F.col("k")) & (F.col("ladder") == F.col("l")))
    rows = rows.select(F.lit(spec.query_id).alias("query_id"), F.lit(spec.epoch).alias("epoch"), "ladder", "poll", "side", "instance", "level", "sensor_id", "record")
    return sketch.sign(rows, spec.signer())


def rung_report(maps: DataFrame, given: DataFrame, registry: DataFrame, ladder: Ladder, spec: LadderSpec) -> DataFrame:
    """ladder, poll, side, instance, level, reason of what is wrong on any rung: the witness must be the sensor's, for this ladder, hash
    to its place, be a member of the poll (its value reaches the poll before) and be on the side that its value says."""
    t = F.array(*[F.lit(x).cast("long") for x in ladder.polls])
    n = F.col("record.n")
    member = (F.col("poll") == 0) | (n >= F.get(t, F.col("poll") - 1))
    instance, level = _rung_place(spec, F.concat_ws("|", "ladder", "poll", F.col("record.sensor_id")))
    placed = level.eqNullSafe(F.col("level")) if instance is None else instance.eqNullSafe(F.col("instance")) & level.eqNullSafe(F.col("level"))
    misplaced = [("wrong_group", ~(F.col("record.of").eqNullSafe(F.col("ladder")) & member)), ("wrong_level", ~placed), ("wrong_side", ~(n >= F.get(t, F.col("poll"))).eqNullSafe(F.col("side")))]
    seen = verify.judge(given, registry, spec.signer(), misplaced, sided=False)
    by = ("ladder", "poll")
    return verify.backed(verify.set_bits(maps, by), seen, (*by, "side", "instance", "level"))


def verified_rungs(values: DataFrame, registry: DataFrame, ladder: Ladder, spec: LadderSpec, maps: DataFrame | None = None, given: DataFrame | None = None) -> DataFrame:
    """ladder, poll, threshold, u_hat, w_hat, prev_hat, rejected, inflation_ok, deflation_ok, ok of every rung. maps and given stand for a
    state that was handed over. The first poll of a ladder is checked against the registered sensors, each other one against the
    poll before."""
    if maps is None or given is None:
        cells = settle(rung_cells(values, ladder, spec))
        maps = cells.groupBy("ladder", "poll", "side", "instance").agg(F.bit_or(one_bit(F.col("level"))).alias("bitmap")) if maps is None else maps
        given = settle(rung_witnesses(cells, values, spec)) if given is None else given
    sums = maps.groupBy("ladder", "poll", "side").agg(F.sum(lowest_zero(F.col("bitmap"))).alias("sum_r"))
    est = sums.withColumn("e", lowest_zero_estimate(F.col("sum_r"), spec.instances, True, spec.mode == "bucketed"))
    hats = est.groupBy("ladder", "poll").agg(*[F.coalesce(F.max(F.when(F.col("side") == s, F.col("e"))), F.lit(0.0)).alias(name) for s, name in ((True, "u_hat"), (False, "w_hat"))])
    # A rung that was suppressed whole has no bits; it stands with zeros, so that its check fails.
    names = F.explode(F.array(*[F.lit(name) for name, _ in spec.amounts]))
    every = values.sparkSession.range(len(ladder.polls)).select(F.col("id").cast("int").alias("poll"), names.alias("ladder"))
    bad = rung_report(maps, given, registry, ladder, spec).groupBy("ladder", "poll").agg(F.count(F.lit(1)).alias("rejected"))
    rows = every.join(hats, ["ladder", "poll"], "left").join(bad, ["ladder", "poll"], "left")
    rows = rows.select("ladder", "poll", F.get(F.array(*[F.lit(x).cast("long") for x in ladder.polls]), F.col("poll")).alias("threshold"), *[F.coalesce(c, F.lit(0.0)).alias(c) for c in ("u_hat", "w_hat")], F.coalesce("rejected", F.lit(0).cast("long")).alias("rejected"))
    n = registry.where("active").count()
    prev = F.coalesce(F.lag("u_hat").over(Window.partitionBy("ladder").orderBy("poll")), F.lit(float(n)))
    rows = rows.withColumn("prev_hat", prev)
    rows = rows.withColumns({"inflation_ok": F.col("rejected") == 0, "deflation_ok": F.col("u_hat") + F.col("w_hat") >= (1 - spec.eps) * F.col("prev_hat")})
    return rows.withColumn("ok", F.col("inflation_ok") & F.col("deflation_ok"))


def totals(rungs: DataFrame, ladder: Ladder, population: float, spec: LadderSpec) -> DataFrame:
    """ladder, total_hat, rejected, ok, low, high: the total up to the first poll that nobody reaches, whether all rungs passed, and the
    interval in which the total then lies."""
    gains = F.array(*[F.lit(g) for g in ladder.poll_weights])
    first_zero = F.coalesce(F.min(F.when(F.col("u_hat") == 0, F.col("poll"))).over(Window.partitionBy("ladder")), F.lit(len(ladder.polls)))
    part = rungs.withColumn("__part", F.when(F.col("poll") < first_zero, F.col("u_hat") * F.get(gains, F.col("poll"))))
    found = part.groupBy("ladder").agg(F.coalesce(F.sum("__part"), F.lit(0.0)).alias("total_hat"), F.sum("rejected").alias("rejected"), F.every("ok").alias("ok"))
    room = 1 - 2 * spec.eps * (1 + spec.eps) * (1 + spec.theta)
    high = (F.col("total_hat") * (1 + spec.theta) + 2 * spec.eps * population) / room if room > 0 else F.lit(None).cast("double")
    return found.withColumns({"low": F.col("total_hat") / ((1 + spec.eps) * (1 + spec.theta)), "high": high})


def verified_totals(df: DataFrame, spec: LadderSpec, registry: DataFrame | None = None, universe: DataFrame | None = None, population: float | tuple[float, float] | None = None) -> tuple[DataFrame, DataFrame]:
    """The checked rungs and the totals of all ladders of the spec, from one shuffle of the records by sensor."""
    universe = df.select(F.col(spec.sensor).alias("sensor_id")) if universe is None else universe
    registry = make_registry(universe, "sensor_id", spec.seed) if registry is None else registry
    values = settle(ladder_values(df, spec, universe))
    ladder = ladder_for(values, spec.theta)
    rungs = settle(verified_rungs(values, registry, ladder, spec))
    n = registry.where("active").count()
    return rungs, totals(rungs, ladder, n, spec)


def verified_sum(df: DataFrame, spec: LadderSpec, registry: DataFrame | None = None, universe: DataFrame | None = None) -> DataFrame:
    """One row: total_hat, rejected, ok, low, high of the sum of the one amount of the spec."""
    return verified_totals(df, spec, registry, universe)[1].drop("ladder")


def verified_signed_sum(df: DataFrame, spec: LadderSpec, value: str, registry: DataFrame | None = None) -> DataFrame:
    """One row for values of either sign: the ladder of the positive parts less that of the negative ones, with both checked."""
    both = replace(spec, amounts=(("plus", f"greatest({value}, 0)"), ("minus", f"greatest(-({value}), 0)")))
    found = verified_totals(df, both, registry)[1]
    of = lambda name, c: F.max(F.when(F.col("ladder") == name, F.col(c)))
    return found.agg(
        (of("plus", "total_hat") - of("minus", "total_hat")).alias("total_hat"), F.sum("rejected").alias("rejected"), F.every("ok").alias("ok"),
        (of("plus", "low") - of("minus", "high")).alias("low"), (of("plus", "high") - of("minus", "low")).alias("high"),
    )


def verified_avg(df: DataFrame, spec: LadderSpec, value: str, registry: DataFrame | None = None) -> DataFrame:
    """One row: average_hat, rejected, ok, low, high: the sum over the count, both by signed ladders, and the quotient of their
    intervals."""
    both = replace(spec, amounts=(("sum", value), ("count", "1")))
    found = verified_totals(df, both, registry)[1]
    of = lambda name, c: F.max(F.when(F.col("ladder") == name, F.col(c)))
    return found.agg(
        (of("sum", "total_hat") / F.nullif(of("count", "total_hat"), F.lit(0.0))).alias("average_hat"), F.sum("rejected").alias("rejected"), F.every("ok").alias("ok"),
        (of("sum", "low") / F.nullif(of("count", "high"), F.lit(0.0))).alias("low"), (of("sum", "high") / F.nullif(of("count", "low"), F.lit(0.0))).alias("high"),
    )


def verified_tuple_poll(df: DataFrame, spec: LadderSpec, pred: str, registry: DataFrame | None = None) -> DataFrame:
    """One row: all_hat, yes_hat, no_hat, rejected, ok: a poll over records. The population of records by one ladder, the records that
    say yes by another, those that say no by a third; every rung is checked, and both answers must add up to the population
    within eps and the rungs' rounding."""
    yes = f"CASE WHEN coalesce({pred}, false) THEN 1 ELSE 0 END"
    three = replace(spec, amounts=(("all", "1"), ("yes", yes), ("no", f"1 - {yes}")))
    found = verified_totals(df, three, registry)[1]
    of = lambda name: F.max(F.when(F.col("ladder") == name, F.col("total_hat")))
    row = found.agg(of("all").alias("all_hat"), of("yes").alias("yes_hat"), of("no").alias("no_hat"), F.sum("rejected").alias("rejected"), F.every("ok").alias("ok"))
    adds_up = F.col("yes_hat") + F.col("no_hat") >= (1 - spec.eps) * F.col("all_hat") / (1 + spec.theta)
    return row.withColumn("ok", F.col("ok") & adds_up)
