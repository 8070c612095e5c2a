"""What the verifiable methods are compared with."""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import canon, h60
from ..functions.signing import message, registry as make_registry, signature
from ..spec import PollSpec
from . import sketch


def plain_count(df: DataFrame, pred: str) -> DataFrame:
    return df.agg(F.count_if(F.coalesce(F.expr(pred), F.lit(False))).alias("n"))


def plain_sum(df: DataFrame, value: Column) -> DataFrame:
    return df.agg(F.sum(value).alias("total"))


def average_state(df: DataFrame, value: Column, by: tuple[str, ...] = ()) -> DataFrame:
    """by, state: the partial state (sum, count) of an average."""
    return df.groupBy(*by).agg(F.struct(F.sum(value).alias("sum"), F.count(value).alias("count")).alias("state"))


def average_of(states: DataFrame) -> DataFrame:
    """The states merged and evaluated."""
    return states.agg(F.sum("state.sum").alias("sum"), F.sum("state.count").alias("count")).withColumn("average", F.col("sum") / F.col("count"))


class PartialAggregate:
    """An aggregate given by three functions: initial(columns of a batch as numpy arrays) -> state, merged(state, state) -> state,
    evaluated(state) -> value. States are made in Arrow batches, one a task, and merged in levels of fan-in partitions, so no
    level gathers more than fan_in states in a task."""

    def __init__(self, initial, merged, evaluated) -> None:
        self.initial, self.merged, self.evaluated = initial, merged, evaluated

    def run_over(self, df: DataFrame, columns: list[str], leaf: Column, fanout: int, levels: int) -> DataFrame:
        """node, state (a pickle) of the nodes at the top of a heap-shaped tree, the root at last: records enter at their leaf, and at
        each level a node's state is merged from those of its children and its own records, each node in one task."""
        import pickle

        initial, merged = self.initial, self.merged

        def emit(states: dict) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(list(states), pa.int64()), pa.array([pickle.dumps(s) for s in states.values()], pa.binary())], ["node", "state"])

        def start(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            states: dict = {}
            for b in batches:
                nodes = b.column("node").to_numpy(zero_copy_only=False)
                for node in np.unique(nodes).tolist():
                    at = np.flatnonzero(nodes == node)
                    made = initial({c: b.column(c).take(pa.array(at)).to_numpy(zero_copy_only=False) for c in columns})
                    states[node] = merged(states[node], made) if node in states else made
            yield emit(states)

        def again(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            states: dict = {}
            for b in batches:
                for node, raw in zip(b.column("node").to_pylist(), b.column("state").to_pylist()):
                    state = pickle.loads(raw)
                    states[node] = merged(states[node], state) if node in states else state
            yield emit(states)

        rows = df.select(leaf.cast("long").alias("node"), *columns).mapInArrow(start, "node long, state binary")
        for _ in range(levels):
            above = F.when(F.col("node") > 0, F.floor((F.col("node") - 1) / fanout)).otherwise(F.lit(0)).cast("long")
            rows = rows.select(above.alias("node"), "state").repartition("node").mapInArrow(again, "node long, state binary")
        return rows

    def run(self, df: DataFrame, columns: list[str], fan_in: int = 32):
        """The value for df. States are the user's own Python values, so they travel as pickles."""
        import pickle

        initial, merged = self.initial, self.merged

        def fold(states: list) -> bytes:
            out = states[0]
            for s in states[1:]:
                out = merged(out, s)
            return pickle.dumps(out)

        def start(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            states = [initial({c: b.column(c).to_numpy(zero_copy_only=False) for c in b.schema.names}) for b in batches if b.num_rows]
            if states:
                yield pa.RecordBatch.from_arrays([pa.array([fold(states)], pa.binary())], ["state"])

        def again(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            states = [pickle.loads(x) for b in batches for x in b.column("state").to_pylist()]
            if states:
                yield pa.RecordBatch.from_arrays([pa.array([fold(states)], pa.binary())], ["state"])

        rows = df.select(*columns).mapInArrow(start, "state binary")
        parts = rows.rdd.getNumPartitions()
        while parts > 1:
            parts = -(-parts // fan_in)
            rows = rows.repartition(parts).mapInArrow(again, "state binary")
        found = rows.collect()
        return self.evaluated(pickle.loads(found[0]["state"])) if found else None


def backhaul(df: DataFrame, spec: PollSpec, registry: DataFrame | None = None) -> DataFrame:
    """shipped, rejected, yes, no: every record is shipped with its signature, checked and counted."""
    registry = make_registry(df, spec.sensor, spec.seed) if registry is None else registry
    fields = tuple(dict.fromkeys([*spec.identity, *(c for c in df.columns if c in spec.pred)]))
    rows = df.select(F.lit(spec.query_id).alias("query_id"), F.lit(spec.epoch).alias("epoch"), F.col(spec.sensor).alias("sensor_id"), F.struct(*fields).alias("record"), spec.side().alias("side"))
    signed = sketch.sign(rows, spec)
    known = registry.select(F.col("sensor_id").alias("__s"), F.col("key").alias("__key_hex"), "active")
    said = message(F.col("query_id"), F.col("epoch"), F.col("sensor_id"), sketch.record_text(signed))
    checked = signed.join(known, F.col("sensor_id") == F.col("__s"), "left").withColumn("good", F.coalesce(F.col("active") & (F.col("sig") == signature(F.col("__key_hex"), said)), F.lit(False)))
    return checked.agg(F.count(F.lit(1)).alias("shipped"), F.count_if(~F.col("good")).alias("rejected"), F.count_if(F.col("good") & F.col("side")).alias("yes"), F.count_if(F.col("good") & ~F.col("side")).alias("no"))


def hash_sample(df: DataFrame, k: int, identity: tuple[str, ...]) -> DataFrame:
    """The k records of least hash: a reservoir whose draws are fixed by the records."""
    return df.withColumn("draw", h60("r", canon(*identity))).orderBy("draw").limit(k)


def reservoir(df: DataFrame, k: int, columns: list[str], seed: int = 7) -> DataFrame:
    """columns, part, seen: for each task a uniform sample of k records and the count of records that it saw."""
    schema = ", ".join(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in columns) + ", part long, seen long"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        rng, held, seen = np.random.default_rng([seed, part]), None, 0
        draws = np.zeros(0)
        for b in batches:
            if not b.num_rows:
                continue
            fresh = rng.random(b.num_rows)
            seen += b.num_rows
            table = pa.Table.from_batches([b]) if held is None else pa.concat_tables([held, pa.Table.from_batches([b])])
            draws = np.concatenate([draws, fresh])
            keep = np.argsort(draws, kind="stable")[:k]
            held, draws = table.take(pa.array(keep)), draws[keep]
        if held is not None:
            n = held.num_rows
            held = held.append_column("part", pa.array([part] * n, pa.int64())).append_column("seen", pa.array([seen] * n, pa.int64()))
            yield from held.combine_chunks().to_batches()

    return df.select(*columns).mapInArrow(run, schema)


def merge_reservoirs(states: DataFrame, k: int, bias: Column | None = None, seed: int = 7) -> DataFrame:
    """k records, drawn from the tasks' samples at their rates. bias, an order of records, is the attack: the aggregator keeps
    the records it likes, and nothing in the state shows it."""
    if bias is not None:
        return states.orderBy(bias).limit(k)
    sizes = states.groupBy("part").agg(F.count(F.lit(1)).alias("__held"))
    weighted = states.join(sizes, "part").withColumn("__draw", F.pow(F.rand(seed), F.col("__held") / F.col("seen")))
    return weighted.orderBy(F.col("__draw").desc()).limit(k).drop("__held", "__draw")


def exact_quantiles(df: DataFrame, column: str, probs: list[float], bins: int = 4096) -> list[float]:
    """Interpolated quantiles of a column, exact, without a buffer of its values: counts over ever narrower ranges find the values at
    the two ranks of each quantile. A round reads one column and returns bins rows for each open range."""
    x = F.col(column).cast("double")
    rows = df.where(x.isNotNull() & ~F.isnan(x)).select(x.alias("x"))
    first = rows.agg(F.count(F.lit(1)).alias("n"), F.min("x").alias("a"), F.max("x").alias("b")).first()
    n = first["n"]
    if not n:
        return [math.nan] * len(probs)
    ranks = sorted({r for p in probs for r in (math.floor(p * (n - 1)), math.ceil(p * (n - 1)))})
    found: dict[int, float] = {}
    # rank -> (low, high, records below low); a range holds low and high.
    open_ = {r: (first["a"], first["b"], 0) for r in ranks}
    while open_:
        for r, (low, high, _) in list(open_.items()):
            if low == high:
                found[r] = low
                del open_[r]
        if not open_:
            break
        spans = sorted({(low, high, below) for low, high, below in open_.values()})
        parts = None
        for i, (low, high, _) in enumerate(spans):
            step = (high - low) / bins
            at = F.least(F.floor((F.col("x") - F.lit(low)) / F.lit(step)), F.lit(bins - 1)) if step > 0 else F.lit(0)
            part = rows.where((F.col("x") >= low) & (F.col("x") <= high)).groupBy(at.cast("int").alias("bin")).agg(F.count(F.lit(1)).alias("n"), F.min("x").alias("a"), F.max("x").alias("b")).withColumn("span", F.lit(i))
            parts = part if parts is None else parts.unionByName(part)
        counts: dict[int, list] = {}
        for row in parts.collect():
            counts.setdefault(row["span"], []).append((row["bin"], row["n"], row["a"], row["b"]))
        for r, (low, high, below) in list(open_.items()):
            seen = below
            for _, k, a, b in sorted(counts[spans.index((low, high, below))]):
                if seen + k > r:
                    # Neighbouring doubles may share a bin for ever; a bin that did not shrink is settled by its few values.
                    if (a, b) == (low, high):
                        values = rows.where((F.col("x") >= a) & (F.col("x") <= b)).groupBy("x").agg(F.count(F.lit(1)).alias("k")).orderBy("x").collect()
                        at = seen
                        for v in values:
                            at += v["k"]
                            if at > r:
                                a = b = v["x"]
                                break
                    open_[r] = (a, b, seen)
                    break
                seen += k
    out = []
    for p in probs:
        at = p * (n - 1)
        low, high = found[math.floor(at)], found[math.ceil(at)]
        out.append(low + (high - low) * (at - math.floor(at)))
    return out


def robust_mean(df: DataFrame, column: str, trim: float) -> DataFrame:
    """mean, trimmed, median, winsorised: aggregates that a few lying sensors cannot move far."""
    low, middle, high = exact_quantiles(df, column, [trim, 0.5, 1 - trim])
    x = F.col(column)
    clipped = F.greatest(F.lit(low), F.least(F.lit(high), x))
    return df.agg(F.avg(x).alias("mean"), F.avg(F.when((x >= low) & (x <= high), x)).alias("trimmed"), F.lit(middle).alias("median"), F.avg(clipped).alias("winsorised"))


def committed(df: DataFrame, identity: tuple[str, ...], value: str, parts: int) -> DataFrame:
    """part, digest, n, total: aggregators commit to their inputs before a spot check."""
    key = canon(*identity)
    rows = df.withColumn("part", F.pmod(h60("p", key), F.lit(parts)))
    # A sum of 60-bit digests commits to the multiset of inputs without an order, so it can be aggregated partially.
    return rows.groupBy("part").agg(F.sum(h60("c", F.concat_ws("|", key, F.col(value).cast("string"))).cast("decimal(38,0)")).alias("digest"), F.count(F.lit(1)).alias("n"), F.sum(value).alias("total"))


def spot_check(commitment: DataFrame, df: DataFrame, identity: tuple[str, ...], value: str, parts: int, probes: list[int]) -> DataFrame:
    """part, honest for the probed parts: the inputs are asked for again and compared with what was committed and summed."""
    truth = committed(df, identity, value, parts).where(F.col("part").isin(probes)).select("part", F.col("digest").alias("d"), F.col("total").alias("t"))
    said = commitment.where(F.col("part").isin(probes))
    return truth.join(said, "part", "left").select("part", F.coalesce((F.col("d") == F.col("digest")) & (F.col("t") == F.col("total")), F.lit(False)).alias("honest"))


def probed_parts(parts: int, probes: int, seed: str) -> list[int]:
    """The parts that the querier draws, after the commitments: those of the least keyed hashes. Whoever does not know the seed
    cannot tell which they will be."""
    draw = lambda p: hashlib.sha256(f"{seed}:{p}".encode()).hexdigest()
    return sorted(sorted(range(parts), key=draw)[:probes])


def native_reference(df: DataFrame, key: str, value: str) -> DataFrame:
    """Unverified sketches that Spark brings: distinct counts, quantiles, counts of one value, frequent values."""
    return df.agg(
        F.approx_count_distinct(key).alias("hyperloglog"),
        F.hll_sketch_estimate(F.hll_sketch_agg(key)).alias("hll_sketch"),
        F.round(F.theta_sketch_estimate(F.theta_sketch_agg(key))).cast("long").alias("theta_sketch"),
        F.percentile_approx(value, 0.5).alias("median"),
        F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double(value), F.lit(0.5)).alias("kll_median"),
        F.length(F.count_min_sketch(F.col(key), F.lit(0.01), F.lit(0.95), F.lit(7))).alias("count_min_bytes"),
        F.size(F.expr(f"approx_top_k({key}, 5)")).alias("top_values"),
        F.countDistinct(key).alias("exact"),
    )
