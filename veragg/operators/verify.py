"""What the querier checks: every set bit is backed by a signed record, and nothing was left out."""

from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import TOP_LEVEL, bit_at, canon, h60, instance_level
from ..functions.signing import is_signed, message, public_keys
from ..spec import PollSpec
from . import sketch
from .sketch import record_text

#: Reasons for which a bit or its witness is rejected.
REASONS = ("missing_witness", "unset_bit", "wrong_query", "unknown_sensor", "wrong_level", "wrong_group", "wrong_bit", "wrong_side", "bad_signature", "below_cutoff", "duplicate")


#: Sensor ids that may be broadcast, at 8 bytes each.
BROADCAST_ROWS = 1_000_000


def right_place(spec: PollSpec, key: Column) -> Column:
    """Whether a witness's key is hashed to its instance and level, by the poll's way of hashing."""
    if spec.mode == "bucketed":
        instance, at = sketch.bucket_of(key, spec.instances)
        return (instance == F.col("instance")) & (at == F.col("level"))
    if spec.mode == "kernel":
        # The survivors only: 2 r log N keys at most go through the kernel's mixer again.
        r = spec.instances

        @F.arrow_udf("int")
        def levels(keys: pa.Array, instances: pa.Array) -> pa.Array:
            k, j = keys.to_numpy(zero_copy_only=False).astype(np.int64), instances.to_numpy(zero_copy_only=False)
            found = np.zeros(len(k), np.int32)
            for a in range(0, len(k), 2048):
                part = sketch.kernel_levels(k[a : a + 2048], r)
                inside = np.clip(j[a : a + 2048], 0, r - 1)
                found[a : a + 2048] = part[np.arange(len(part)), inside]
            return pa.array(found, pa.int32())

        return levels(h60("id", key), F.col("instance")) == F.col("level")
    return instance_level(F.col("instance"), key, spec.family, spec.instances) == F.col("level")


def judge(witnesses: DataFrame, registry: DataFrame, spec: PollSpec, misplaced: list[tuple[str, Column]], sided: bool = True, more: tuple[tuple[str, Column], ...] = ()) -> DataFrame:
    """witnesses (query_id, epoch, sensor_id, record, sig and the columns of their state) with reason, null for good ones: one judge
    for all signed states. Everything is computed anew from the record: misplaced and more are conditions, on __key (the
    canonical text of the record's identity) and the columns of the state, for which a witness is rejected, with their reasons;
    more come last. sided: whether the state claims a side, against which the predicate is evaluated. The witnesses are few, so
    the registry is joined to them."""
    key = canon(*[F.col(f"record.`{c}`") for c in spec.identity])
    known = registry.select(F.col("sensor_id").alias("__s"), F.col("key").alias("__key_hex"), F.col("active").alias("__active"))
    # Only the named sensors' keys are wanted of a registry that may hold billions. The list of witnesses comes from parties who
    # are not trusted, so its size is counted before it is broadcast.
    named = witnesses.select(F.col("sensor_id").alias("__n")).distinct()
    named = F.broadcast(named) if named.count() <= BROADCAST_ROWS else named
    known = known.join(named, F.col("__s") == F.col("__n"), "left_semi")
    if spec.scheme == "ed25519":
        known = known.withColumn("__key_hex", public_keys("__key_hex"))
    # Few bytes, many hashes: the work is spread behind the join, after which the witnesses may lie in one task.
    rows = sketch.spread(witnesses.join(known, F.col("sensor_id") == F.col("__s"), "left"), sketch.SIGNING, witnesses)
    rows = rows.withColumns({"__key": key, "__said": message(F.col("query_id"), F.col("epoch"), F.col("sensor_id"), record_text(witnesses))})
    rows = rows.withColumns({f"__not_{i}": condition for i, (_, condition) in enumerate(misplaced)})
    rows = rows.withColumn("__signed", is_signed(spec.scheme, F.col("__key_hex"), F.col("__said"), F.col("sig")))
    fields = [f.name for f in witnesses.schema["record"].dataType.fields]
    flat = rows.select("*", *[F.col(f"record.`{c}`").alias(c) for c in fields if c not in rows.columns])
    reason = F.when(~F.col("query_id").eqNullSafe(F.lit(spec.query_id)) | ~F.col("epoch").eqNullSafe(F.lit(spec.epoch)), "wrong_query")
    reason = reason.when(F.col("__s").isNull() | ~F.col("__active") | ~F.col(f"record.`{spec.sensor}`").eqNullSafe(F.col("sensor_id")), "unknown_sensor")
    for i, (name, _) in enumerate(misplaced):
        reason = reason.when(F.coalesce(F.col(f"__not_{i}"), F.lit(True)), name)
    if sided:
        reason = reason.when(~spec.side().eqNullSafe(F.col("side")), "wrong_side")
    reason = reason.when(~F.coalesce(F.col("__signed"), F.lit(False)), "bad_signature")
    for name, condition in more:
        reason = reason.when(F.coalesce(condition, F.lit(True)), name)
    return flat.withColumn("reason", reason).select(*witnesses.columns, "reason")


def judged(witnesses: DataFrame, registry: DataFrame, spec: PollSpec, by: tuple[str, ...] = ()) -> DataFrame:
    """Witnesses of a signed FM sketch (by, side, instance, level, ...) with reason. by: columns of the group that a witness is for;
    the record must be of that group."""
    group = [("wrong_group", ~functools.reduce(Column.__and__, [F.col(c).eqNullSafe(F.col(f"record.`{c}`")) for c in by]))] if by else []
    return judge(witnesses, registry, spec, [("wrong_level", ~right_place(spec, canon(*[F.col(f"record.`{c}`") for c in spec.identity]))), *group])


def set_bits(maps: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """(by,) side, instance, level of the set bits."""
    rows = maps.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(TOP_LEVEL))))
    return rows.where(bit_at(F.col("bitmap"), F.col("level")) == 1).select(*by, "side", "instance", "level")


def backed(bits: DataFrame, seen: DataFrame, place: tuple[str, ...]) -> DataFrame:
    """place, reason of what is wrong with a state: bits that no good witness backs, witnesses that are rejected, and good
    witnesses for clear bits. seen: judged witnesses. Duplicates do no harm; null groups are groups."""
    # One pass over the judged witnesses and one aggregate of fixed width: what is known of a place is a set of flags.
    flag = {name: 1 << i for i, name in enumerate((*REASONS, "__set", "__good"))}
    said = F.when(F.col("reason").isNull(), flag["__good"])
    for name in REASONS:
        said = said.when(F.col("reason") == name, flag[name])
    said = said.otherwise(F.raise_error(F.concat(F.lit("no such reason: "), F.col("reason"))).cast("int"))
    rows = bits.select(*place, F.lit(flag["__set"]).alias("__flags")).unionByName(seen.select(*place, said.alias("__flags")))
    flags = F.col("__flags")
    rows = rows.groupBy(*place).agg(F.bit_or("__flags").alias("__flags"))
    has = lambda name: flags.bitwiseAND(F.lit(flag[name])) != 0
    wrong = [F.when(has(name), F.lit(name)) for name in REASONS[2:]]
    wrong += [F.when(has("__set") & ~has("__good"), F.lit("missing_witness")), F.when(has("__good") & ~has("__set"), F.lit("unset_bit"))]
    return rows.where(flags != flag["__set"] | flag["__good"]).select(*place, F.explode(F.array_compact(F.array(*wrong))).alias("reason"))


def witnesses(maps: DataFrame, given: DataFrame, registry: DataFrame, spec: PollSpec, by: tuple[str, ...] = ()) -> DataFrame:
    """The report: (by,) side, instance, level, reason of bits that no good witness backs, of witnesses that are rejected and of
    witnesses for clear bits. Empty if the sketch is what honest sensors made."""
    return backed(set_bits(maps, by), judged(given, registry, spec, by), (*by, "side", "instance", "level"))
