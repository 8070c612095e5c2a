"""The experiment workloads: benign runs, the two attack strategies, and what goes with them.

Bitmaps of unions are ORs of bitmaps, so each (run, instance, record) is hashed once: records are dealt into atoms by a
selectivity decile and a coverage band, and every cell of an experiment's grid is an OR over atoms. A run's atoms, 40 x r
numbers for each side, are evaluated together; their size does not depend on the number of records.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import canon, h60
from ..operators.sketch import kernel_levels
from . import adversary, metrics

COVERAGES = (1 / 64, 1 / 16, 1 / 4, 1.0)
DECILES = 10


def atoms(df: DataFrame, identity: tuple[str, ...], runs: int = 50, instances: int = 256, seed: int = 1) -> DataFrame:
    """run, decile, band, n, bitmaps: for each run the bitmaps of each atom. decile: a record votes yes at selectivity s if its
    decile is below 10 s. band: the smallest coverage under which the record's sensor is. Tasks emit atoms only."""
    key = canon(*identity)
    share = h60("cov", key) / F.lit(float(1 << 60))
    band = sum([(share >= c).cast("int") for c in COVERAGES[:-1]], F.lit(0))
    decile = F.floor(h60("sel", key) / F.lit(float(1 << 60)) * DECILES).cast("int")
    rows = df.select(F.xxhash64(key).alias("key64"), decile.alias("decile"), band.alias("band"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [(b.column("key64").to_numpy(zero_copy_only=False), (b.column("decile").to_numpy(zero_copy_only=False) * len(COVERAGES) + b.column("band").to_numpy(zero_copy_only=False)).astype(np.int64)) for b in batches if b.num_rows]
        if not held:
            return
        keys, atom = np.concatenate([h[0] for h in held]).astype(np.int64), np.concatenate([h[1] for h in held])
        order = np.argsort(atom, kind="stable")
        keys, atom = keys[order], atom[order]
        starts = np.flatnonzero(np.concatenate([[True], atom[1:] != atom[:-1]]))
        names, sizes = atom[starts], np.diff(np.concatenate([starts, [len(atom)]]))
        for i in range(runs):
            maps = np.zeros((len(names), instances), np.uint64)
            for a, (s, n) in enumerate(zip(starts, sizes)):
                for at in range(s, s + n, 8192):
                    bits = np.uint64(1) << kernel_levels(keys[at : min(at + 8192, s + n)], instances, seed * 100_003 + i).astype(np.uint64)
                    maps[a] |= np.bitwise_or.reduce(bits, axis=0)
            yield pa.RecordBatch.from_arrays([
                pa.array([i] * len(names), pa.int32()), pa.array(names // len(COVERAGES), pa.int32()), pa.array(names % len(COVERAGES), pa.int32()),
                pa.array(sizes, pa.int64()), pa.array(list(maps.view(np.int64)), pa.list_(pa.int64())),
            ], ["run", "decile", "band", "n", "bitmaps"])

    parts = rows.mapInArrow(run, "run int, decile int, band int, n long, bitmaps array<long>")
    bits = parts.select("run", "decile", "band", F.posexplode("bitmaps").alias("instance", "bitmap")).groupBy("run", "decile", "band", "instance").agg(F.bit_or("bitmap").alias("bitmap"))
    whole = bits.groupBy("run", "decile", "band").agg(F.transform(F.sort_array(F.collect_list(F.struct("instance", "bitmap"))), lambda x: x["bitmap"]).alias("bitmaps"))
    sizes = parts.groupBy("run", "decile", "band").agg(F.sum("n").alias("n"))
    return whole.join(sizes, ["run", "decile", "band"])


RUN = "run int, strategy string, selectivity double, target double, coverage double, epsilon double, y_hat double, w_hat double, y_true double, n double, alarm boolean, in_bounds boolean"


def simulated(found: DataFrame, selectivities=(0.2, 0.5, 0.7), benign=tuple(i / 10 for i in range(1, 11)), epsilons=(0.05, 0.1, 0.15, 0.2, 0.25), attack_eps=(0.15, 0.25), safe_eps=(0.1, 0.25), targets: int = 8, policy: str = "from_cut") -> DataFrame:
    """One row for each run and cell of the grid: benign (every selectivity and tolerance), targeted (targets from the
    selectivity down to 0, every coverage) and safe (every selectivity and coverage). found: the atoms of at least one run."""

    def evaluate(pdf: pd.DataFrame) -> pd.DataFrame:
        r = len(pdf["bitmaps"].iloc[0])
        maps, size = np.zeros((DECILES, len(COVERAGES), r), np.uint64), np.zeros((DECILES, len(COVERAGES)))
        for d, b, n, m in zip(pdf["decile"], pdf["band"], pdf["n"], pdf["bitmaps"]):
            maps[d, b], size[d, b] = np.asarray(m, np.int64).view(np.uint64), n
        total, run, out = size.sum(), int(pdf["run"].iloc[0]), []
        # Coverage j holds bands 0..j; a full coverage leaves no honest part.
        fold = lambda part: np.bitwise_or.reduce(part.reshape(-1, r), axis=0) if part.size else np.zeros(r, np.uint64)

        def row(strategy, sel, target, coverage, eps, y, w, truth):
            low, high = truth - eps * (total + (total - truth)), truth * (1 + eps)
            out.append((run, strategy, sel, target, coverage, eps, y, w, truth, total, bool(y + w < (1 - eps) * total), bool(low <= y <= high)))

        for sel in sorted({*benign, *selectivities}):
            d = round(sel * DECILES)
            truth = size[:d].sum()
            no_count = adversary.count_of(fold(maps[d:]))
            if sel in benign:
                y = adversary.count_of(fold(maps[:d]))
                for eps in epsilons:
                    row("benign", sel, sel, 0.0, eps, y, no_count, truth)
            for j, coverage in enumerate(COVERAGES):
                mine, rest = fold(maps[:d, : j + 1]), fold(maps[:d, j + 1 :])
                if sel in selectivities:
                    for t in range(targets + 1):
                        target = sel * (1 - t / targets)
                        y = adversary.count_of(adversary.targeted(mine, target * total * coverage, policy) | rest)
                        for eps in attack_eps:
                            row("targeted", sel, target, coverage, eps, y, no_count, truth)
                if sel in benign:
                    for eps in safe_eps:
                        covered = size[:, : j + 1].sum()
                        y = adversary.count_of(adversary.safe(mine, fold(maps[d:, : j + 1]), eps, covered, policy) | rest)
                        row("safe", sel, sel, coverage, eps, y, no_count, truth)
        return pd.DataFrame(out, columns=[c.split()[0] for c in RUN.split(", ")])

    return found.groupBy("run").applyInPandas(evaluate, RUN)


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/events.parquet")


def all_runs(spark: SparkSession, sf_dir: str, runs: int = 50, instances: int = 256, **grid) -> DataFrame:
    return simulated(atoms(events(spark, sf_dir).select("event_id"), ("event_id",), runs, instances), **grid)


def benign(spark: SparkSession, sf_dir: str, runs: int = 50, instances: int = 256) -> DataFrame:
    """Rates without an attack, for each selectivity and tolerance."""
    return metrics.rates(all_runs(spark, sf_dir, runs, instances).where("strategy = 'benign'"))


def targeted(spark: SparkSession, sf_dir: str, runs: int = 50, instances: int = 256) -> DataFrame:
    """Rates and suppressed selectivity for each target, coverage and tolerance."""
    return metrics.rates(all_runs(spark, sf_dir, runs, instances).where("strategy = 'targeted'"), ("selectivity", "target", "coverage", "epsilon"))


def safe(spark: SparkSession, sf_dir: str, runs: int = 50, instances: int = 256) -> DataFrame:
    """Deflation bias of the attacker who avoids alarms."""
    return metrics.rates(all_runs(spark, sf_dir, runs, instances).where("strategy = 'safe'"))
