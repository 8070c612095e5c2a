"""FM sketches and their signed form: a witness for every set bit."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import TOP_LEVEL, bit_at, canon, cents, h60, instance_level, level, one_bit
from ..functions.signing import hmac, message, signed_by, with_pads
from ..spec import PollSpec


#: What a signature or its check costs, in rows of plain work.
SIGNING = 64


def votes(df: DataFrame, spec: PollSpec, by: tuple[str, ...] = ()) -> DataFrame:
    """sensor_id, key, key64, side (and the columns by): one row for each record. The predicate is not a filter, as the
    complement needs the other records, too."""
    key = canon(*spec.identity)
    return df.select(*by, F.col(spec.sensor).alias("sensor_id"), key.alias("key"), h60("id", key).alias("key64"), spec.side().alias("side"))


def _held(df: DataFrame) -> tuple[int, int]:
    """Splits and bytes of what df is computed from. Settled frames inherit the estimates of the plan that made them, which joins
    blow up; so the bytes of their files are asked for. Behind a join or an aggregate rows are packed by bytes; a settled frame
    that is only read keeps its splits."""
    context, plan = df.sparkSession.sparkContext, df._jdf.queryExecution().optimizedPlan()
    split = int(df.sparkSession._jsparkSession.sessionState().conf().filesMaxPartitionBytes())
    leaves = [plan.collectLeaves().apply(i) for i in range(plan.collectLeaves().size())]
    files = [x.rdd().getCheckpointFile() if x.getClass().getSimpleName() == "LogicalRDD" else None for x in leaves]
    if not any(f is not None and f.isDefined() for f in files):
        size = int(str(plan.stats().sizeInBytes()))
        return size // split + 1, size
    size = 0
    for leaf, file in zip(leaves, files):
        if file is not None and file.isDefined():
            at = context._jvm.org.apache.hadoop.fs.Path(file.get())
            size += at.getFileSystem(context._jsc.hadoopConfiguration()).getContentSummary(at).getLength()
        else:
            size += int(str(leaf.stats().sizeInBytes()))
    node = plan
    while node.children().size() == 1 and node.getClass().getSimpleName() in ("Project", "Filter", "Generate"):
        node = node.children().apply(0)
    only_read = node.getClass().getSimpleName() == "LogicalRDD"
    return max(size // split + 1, node.rdd().getNumPartitions() if only_read else 0), size


def spread(df: DataFrame, factor: int, like: DataFrame | None = None) -> DataFrame:
    """df over all cores if each of its rows is about to become `factor` rows of work while it (or like, where the size of df is not to
    be foretold) has fewer splits than there are cores. Large inputs have splits enough and are left alone: nothing is
    shuffled."""
    if df.isStreaming:
        return df
    splits, size = _held(df if like is None else like)
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if splits < cores and size * factor > 1 << 22 else df


def bucket_of(key: Column, r: int) -> tuple[Column, Column]:
    """Instance and level of a key in bucketed mode: one hash gives both."""
    h = h60("b", key)
    rest = F.shiftright(h, int(np.log2(r))) if r & (r - 1) == 0 else F.floor(h / r).cast("long")
    return (h % r).cast("int"), level(rest)


def positions(voted: DataFrame, spec: PollSpec) -> DataFrame:
    """voted with instance and level: r rows for each record, or one in bucketed mode."""
    r = spec.instances
    if spec.mode == "bucketed":
        instance, at = bucket_of(F.col("key"), r)
        return voted.withColumns({"instance": instance, "level": at})
    rows = spread(voted, r).withColumn("instance", F.explode(F.sequence(F.lit(0), F.lit(r - 1))))
    return rows.withColumn("level", instance_level(F.col("instance"), F.col("key"), spec.family, r))


def exemplar(spec: PollSpec) -> Column:
    """The record that witnesses a bit, as its key64. All choices are fixed-width, so the aggregate stays a hash aggregate."""
    if spec.exemplar == "min":
        return F.min("key64")
    if spec.exemplar == "random":
        return F.min_by("key64", F.xxhash64(F.lit(spec.query_id), "key64"))
    if spec.exemplar == "first":
        return F.any_value("key64")
    raise ValueError(f"no exemplar policy {spec.exemplar!r}")


def cells(df: DataFrame, spec: PollSpec, by: tuple[str, ...] = ()) -> DataFrame:
    """(by,) side, instance, level, key64: the set bits with their exemplars. Partial aggregates send at most 2 r log N rows
    a task."""
    if spec.mode == "kernel":
        return kernel_cells(df, spec, by)
    return positions(votes(df, spec, by), spec).groupBy(*by, "side", "instance", "level").agg(exemplar(spec).alias("key64"))


def two_pass_cells(df: DataFrame, spec: PollSpec, low: int = 6, slice_bits: int = 4) -> tuple[DataFrame, DataFrame]:
    """Bitmaps and cells for inputs of very many tasks, in which one exemplar a bit from each task is the largest shuffle. First
    bitmaps only, r numbers a side and task. Then witnesses: rare levels (low and above) from all records, common ones from a
    slice of the records, and what the slice lacks from all records again, for the missing bits alone."""
    from .durable import settle

    voted = votes(df, spec)
    bits = positions(voted.select("key", "side"), spec).groupBy("side", "instance").agg(F.bit_or(one_bit(F.col("level"))).alias("bitmap"))
    maps = settle(bits)
    least = lambda rows: rows.groupBy("side", "instance", "level").agg(F.min("key64").alias("key64"))
    rare = least(positions(voted, spec).where(F.col("level") >= low))
    sliced = voted.where(F.pmod(F.col("key64"), F.lit(1 << slice_bits)) == 0)
    common = least(positions(sliced, spec).where(F.col("level") < low))
    found = settle(rare.unionByName(common))
    wanted = maps.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(TOP_LEVEL)))).where(bit_at(F.col("bitmap"), F.col("level")) == 1).select("side", "instance", "level")
    missing = settle(wanted.join(found, ["side", "instance", "level"], "left_anti"))
    if missing.isEmpty():
        return maps, found
    # 2 sides x 60 levels x instances at most.
    rest = positions(voted, spec).join(F.broadcast(missing), ["side", "instance", "level"], "left_semi")
    return maps, found.unionByName(least(rest))


def tree_merge(parts: DataFrame, fan_in: int = 64, by: tuple[str, ...] = ()) -> DataFrame:
    """One state from very many partial ones (part, side, instance, level, key64) by way of groups of fan_in parts, so that no
    reducer reads a row from every task."""
    middle = parts.groupBy(*by, F.floor(F.col("part") / fan_in).alias("__group"), "side", "instance", "level").agg(F.min("key64").alias("key64"))
    return middle.groupBy(*by, "side", "instance", "level").agg(F.min("key64").alias("key64"))


def merge(*states: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """The union of sketches of the same query: bits are ORed, one exemplar a bit stays."""
    rows = states[0]
    for s in states[1:]:
        rows = rows.unionByName(s)
    return rows.groupBy(*by, "side", "instance", "level").agg(F.min("key64").alias("key64"))


def bitmaps(state: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """(by,) side, instance, bitmap."""
    return state.groupBy(*by, "side", "instance").agg(F.bit_or(one_bit(F.col("level"))).alias("bitmap"))


def merge_bitmaps(*states: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    rows = states[0]
    for s in states[1:]:
        rows = rows.unionByName(s)
    return rows.groupBy(*by, "side", "instance").agg(F.bit_or("bitmap").alias("bitmap"))


def attach(state: DataFrame, df: DataFrame, spec: PollSpec, by: tuple[str, ...] = (), fields: tuple[str, ...] | None = None) -> DataFrame:
    """Witnesses: the set bits with their exemplars' sensors and records. Only survivors are joined back: at most
    2 r log N of them for each poll, so this side may be broadcast by size."""
    fields = fields or tuple(dict.fromkeys([*spec.identity, *(c for c in df.columns if c in spec.pred)]))
    key = canon(*spec.identity)
    groups = [c for c in by if c in df.columns]
    payload = df.select(h60("id", key).alias("k"), F.col(spec.sensor).alias("sensor_id"), F.struct(*fields).alias("record"), *[F.col(c).alias(f"__{c}") for c in groups])
    chosen = state.select(F.col("key64").alias("k")).distinct()
    if not by:
        chosen = F.broadcast(chosen)  # 2 sides x 60 levels x instances at most, whatever the relation holds
    kept = payload.join(chosen, "k", "left_semi").dropDuplicates(["k", *[f"__{c}" for c in groups]])
    same = F.col("key64") == F.col("k")
    for c in groups:
        same = same & F.col(c).eqNullSafe(F.col(f"__{c}"))
    lead = [c for c in by if c != "query_id"]
    return state.join(kept, same).select(*lead, F.lit(spec.query_id).alias("query_id"), F.lit(spec.epoch).alias("epoch"), "side", "instance", "level", "key64", "sensor_id", "record")


def record_text(witnesses: DataFrame) -> Column:
    """Canonical text of the whole record of each witness: doubles as cents, times as microseconds."""
    parts = []
    for f in witnesses.schema["record"].dataType.fields:
        c, kind = F.col(f"record.`{f.name}`"), f.dataType.simpleString()
        parts.append(cents(c) if kind in ("double", "float") else F.unix_micros(c.cast("timestamp")) if kind.startswith("timestamp") else F.to_json(c) if kind.startswith(("array", "struct", "map")) else c)
    return canon(*parts)


def sign(witnesses: DataFrame, spec: PollSpec) -> DataFrame:
    """Witnesses with sig. Choice never looks at signatures, so signing the survivors gives what signing all records gives."""
    said = message(F.col("query_id"), F.col("epoch"), F.col("sensor_id"), record_text(witnesses))
    witnesses = spread(witnesses, SIGNING)
    if spec.scheme == "ed25519":
        return witnesses.withColumn("sig", signed_by(spec.scheme, F.col("sensor_id"), spec.seed, said))
    rows = with_pads(witnesses, spec.seed)
    return rows.withColumn("sig", hmac(F.col("ipad"), F.col("opad"), said)).drop("ipad", "opad")


def signed_fm(df: DataFrame, spec: PollSpec) -> DataFrame:
    """The signed sketch of both sides: one signed witness for each set bit."""
    return sign(attach(cells(df, spec), df, spec), spec)


#: Instances of all groups together for which a task of the kernel keeps tables, at 480 bytes each.
KERNEL_TABLES = 1 << 17


def kernel_cells(df: DataFrame, spec: PollSpec, by: tuple[str, ...] = ()) -> DataFrame:
    """Set bits and exemplars from Arrow batches: each task keeps r x 60 least keys for each side and group and emits only
    these, so no record is multiplied by r. The hash is a 64-bit mixer seeded by the instance."""
    r = spec.instances
    groups = ", ".join(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in by)
    schema = (groups + ", " if groups else "") + "side boolean, instance int, level int, key64 long"

    def emitted(group: tuple, table: np.ndarray, kinds: pa.Schema) -> pa.RecordBatch:
        j, lev = np.nonzero(table != np.iinfo(np.int64).max)
        lead = [pa.array([v] * len(j), kinds.field(c).type) for c, v in zip([*by, "side"], group)]
        return pa.RecordBatch.from_arrays([*lead, pa.array(j, pa.int32()), pa.array(lev, pa.int32()), pa.array(table[j, lev], pa.int64())], [*by, "side", "instance", "level", "key64"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        least: dict[tuple, np.ndarray] = {}
        kinds = None
        for batch in batches:
            if not batch.num_rows:
                continue
            kinds = batch.schema
            # Groups are numbered by dictionaries of their columns; one sort brings the rows of each together.
            code, names = np.zeros(batch.num_rows, np.int64), []
            for c in [*by, "side"]:
                column = batch.column(c).dictionary_encode(null_encoding="encode")
                names.append(column.dictionary.to_pylist())
                code = code * len(names[-1]) + column.indices.to_numpy()
            order = np.argsort(code, kind="stable")
            keys = batch.column("key64").to_numpy(zero_copy_only=False).astype(np.int64)[order]
            starts = np.concatenate([[0], np.flatnonzero(np.diff(code[order])) + 1, [len(code)]])
            for a, b in zip(starts.tolist(), starts[1:].tolist()):
                at, group = int(code[order[a]]), []
                for values in reversed(names):
                    at, place = divmod(at, len(values))
                    group.append(values[place])
                table = least.setdefault(tuple(reversed(group)), np.full((r, TOP_LEVEL + 1), np.iinfo(np.int64).max))
                for x in range(a, b, 4096):
                    fold_levels(keys[x : min(b, x + 4096)], table)
            # What is emitted early is merged by the aggregate behind the kernel like any partial state.
            if len(least) * r > KERNEL_TABLES:
                for group, table in least.items():
                    yield emitted(group, table, kinds)
                least = {}
        for group, table in least.items():
            yield emitted(group, table, kinds)

    parts = votes(df, spec, by).select(*by, "side", "key64").mapInArrow(run, schema)
    return parts.groupBy(*by, "side", "instance", "level").agg(F.min("key64").alias("key64"))


def mixed(x: np.ndarray) -> np.ndarray:
    """A published 64-bit finaliser (multiply, xor-shift)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def kernel_levels(keys: np.ndarray, instances: int, salt: int = 0) -> np.ndarray:
    """keys x instances: levels below 60."""
    seeds = mixed((np.arange(instances, dtype=np.uint64) + np.uint64(salt) * np.uint64(1_000_003) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15))
    h = mixed(keys.view(np.uint64)[:, None] ^ seeds[None, :])
    low = h & (~h + np.uint64(1))
    return np.minimum(np.where(h == 0, TOP_LEVEL, np.bitwise_count(low - np.uint64(1))), TOP_LEVEL).astype(np.int8)


def fold_levels(keys: np.ndarray, table: np.ndarray) -> None:
    """The least key for each instance and level, folded into the table."""
    r = table.shape[0]
    lev = kernel_levels(keys, r)
    flat = (np.arange(r)[None, :] * table.shape[1] + lev).ravel()
    np.minimum.at(table.reshape(-1), flat, np.repeat(keys, r))
