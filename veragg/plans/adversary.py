"""What hostile aggregators do to partial states: filters and unions on states, and two strategies on bitmaps."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import h60
from ..operators.estimate import PHI


def drop_psr(states: DataFrame, nodes: list[int], column: str = "node") -> DataFrame:
    """Whole partial states vanish."""
    return states.where(~F.col(column).isin(nodes))


def clear_bits(state: DataFrame, pred: str) -> DataFrame:
    """Set bits, with their witnesses, vanish where pred holds on (side, instance, level)."""
    return state.where(~F.expr(pred))


def drop_items(sample: DataFrame, share: float) -> DataFrame:
    """A share of a sample vanishes."""
    return sample.where(h60("drop", F.col("key64").cast("string")) >= F.lit(int(share * (1 << 60))))


def raise_cutoff(sample: DataFrame, at: int, by: int = 1) -> tuple[int, DataFrame]:
    """The sample level is raised without need, so that low levels vanish."""
    return at + by, sample.where(F.col("level") >= at + by)


def inject_bits(maps: DataFrame, extra: int, side: bool = True) -> DataFrame:
    """Low bits are set without witnesses."""
    return maps.withColumn("bitmap", F.when(F.col("side") == side, F.col("bitmap").bitwiseOR(F.lit((1 << extra) - 1))).otherwise(F.col("bitmap")))


def forge(witnesses: DataFrame, kind: str, pick: Column) -> DataFrame:
    """Witnesses changed where pick holds: signature, sensor, level, query or side."""
    change = {
        "signature": ("sig", F.sha2(F.concat(F.lit("forged"), F.col("sig")), 256)),
        "sensor": ("sensor_id", -1 - F.col("sensor_id")),
        "level": ("level", F.col("level") + 1),
        "query": ("query_id", F.concat(F.col("query_id"), F.lit("-old"))),
        "side": ("side", ~F.col("side")),
    }
    name, value = change[kind]
    return witnesses.withColumn(name, F.when(pick, value.cast(witnesses.schema[name].dataType)).otherwise(F.col(name)))


def move_level(sample: DataFrame, pick: Column, by: int = 1) -> DataFrame:
    """Sampled records claim another level."""
    return sample.withColumn("level", F.when(pick, F.col("level") + by).otherwise(F.col("level")))


def lowest_zeros(maps: np.ndarray) -> np.ndarray:
    """The lowest clear bit of each bitmap."""
    m = maps.astype(np.uint64)
    return np.bitwise_count((~m & (m + np.uint64(1))) - np.uint64(1)).astype(np.int64)


def count_of(maps: np.ndarray) -> float:
    """The lowest-zero estimate of a vector of bitmaps; 0 if no bit is set."""
    return 0.0 if not maps.any() else 2.0 ** (lowest_zeros(maps).mean()) / PHI


def shorten(maps: np.ndarray, goal: int, policy: str = "from_cut") -> np.ndarray:
    """The bitmaps after the longest runs of low ones were cut, one at a time, until their lengths add up to the goal. from_cut
    clears every bit from the cut on; prefix_only clears the one bit at the cut."""
    r = lowest_zeros(maps)
    if r.sum() <= goal:
        return maps
    low, high = 0, int(r.max())
    while low < high:  # the highest level at which cutting all longer runs reaches the goal
        middle = (low + high + 1) // 2
        low, high = (middle, high) if np.minimum(r, middle).sum() <= goal else (low, middle - 1)
    cut = np.minimum(r, low)
    # Some runs keep one more, as far as the goal allows; the last ones in order of place.
    spare = goal - cut.sum()
    if spare > 0:
        longer = np.flatnonzero(r > low)[::-1][: int(spare)]
        cut[longer] += 1
    out = maps.copy()
    hit = cut < r
    keep = (np.uint64(1) << cut.astype(np.uint64)) - np.uint64(1)
    m = out.astype(np.uint64)
    m[hit] = m[hit] & (keep[hit] if policy == "from_cut" else ~(np.uint64(1) << cut[hit].astype(np.uint64)))
    return m.astype(maps.dtype)


def targeted(yes: np.ndarray, target: float, policy: str = "from_cut") -> np.ndarray:
    """The yes bitmaps, cut until the attacker's own estimate is at most target."""
    if count_of(yes) <= target:
        return yes
    goal = math.floor(len(yes) * math.log2(target * PHI) + 1e-9) if target * PHI > 1 else 0
    out = shorten(yes, goal, policy)
    return np.zeros_like(out) if target <= 0 and policy == "from_cut" else out


def safe(yes: np.ndarray, no: np.ndarray, eps: float, covered: float, policy: str = "from_cut") -> np.ndarray:
    """The yes bitmaps, cut as far as the attacker's own view of the check still passes: she knows how many sensors she covers.
    The last state that passes is kept."""
    need = (1 - eps) * covered - count_of(no)
    if count_of(yes) < need:
        return yes
    if need <= 0:
        return np.zeros_like(yes) if policy == "from_cut" else shorten(yes, 0, policy)
    goal = max(0, math.ceil(len(yes) * math.log2(need * PHI) - 1e-9))
    out = shorten(yes, goal, policy)
    return out if count_of(out) >= need else yes
