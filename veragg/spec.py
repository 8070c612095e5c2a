"""What a query asks for, and with which tolerances."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class PollSpec:
    """A predicate poll over one relation.

    sensor: column of the sensor's id. identity: columns that tell records apart; the sensor's id must be one of them, as a
    record of another sensor would count like the own one. pred: SQL predicate; a null answer is a no. instances: FM bitmaps.
    family: md5, xx or affine. mode: exploded (a row for each record and instance), bucketed (one hash a record picks the
    instance) or kernel (partial states in Arrow batches). exemplar: which record witnesses a bit: min, random or first.
    scheme: hmac (checked by those who hold the keys) or ed25519 (checked by anyone)."""

    query_id: str
    sensor: str
    identity: tuple[str, ...]
    pred: str
    eps: float = 0.15
    delta: float = 0.2
    instances: int = 16
    family: str = "md5"
    mode: str = "exploded"
    exemplar: str = "min"
    epoch: int = 1
    seed: str = "veragg"
    scheme: str = "hmac"

    def __post_init__(self) -> None:
        if self.sensor not in self.identity:
            raise ValueError(f"identity must hold the sensor's id {self.sensor!r}")
        for name, value, known in (("family", self.family, ("md5", "xx", "affine")), ("mode", self.mode, ("exploded", "bucketed", "kernel")), ("exemplar", self.exemplar, ("min", "random", "first")), ("scheme", self.scheme, ("hmac", "ed25519"))):
            if value not in known:
                raise ValueError(f"no {name} {value!r}")

    def side(self) -> Column:
        return F.coalesce(F.expr(self.pred), F.lit(False))

    def complement(self) -> PollSpec:
        """The negated poll. Records on which the predicate is null said no, so they are in the complement."""
        return replace(self, pred=f"NOT coalesce({self.pred}, false)")


def instances_for(eps: float, delta: float, const: float = 1.0) -> int:
    """FM instances for an (eps, delta) estimate, up to the constant: log2(2/delta) / eps^2."""
    return math.ceil(const * math.log2(2 / delta) / eps**2)


def sample_target(eps: float, delta: float, sigma: float | None = None, const: float = 1.0) -> int:
    """Records to sample: for the size guarantee, or for polls of selectivity sigma or more."""
    if sigma is None:
        return math.ceil(const * math.log2(2 / delta) / eps**2)
    return math.ceil(const * math.log2(6 / delta) / (sigma * (1 - eps) * eps**2))


def rung_instances(eps: float, delta: float, theta: float, tuples: float, const: float = 1.0) -> int:
    """FM instances for each rung of a ladder."""
    return math.ceil(const * math.log2(max(2.0, math.log2(max(2.0, tuples)) / (theta * delta))) / eps**2)


def rungs_for(theta: float, tuples: float) -> int:
    return math.ceil(math.log2(max(2.0, tuples)) / theta)


def bounds_poll(yes: float, population: float, eps: float) -> tuple[float, float]:
    """Where a poll that passed its checks lies: at worst eps (N + W) below, eps Y above."""
    no = population - yes
    return yes - eps * (population + no), yes * (1 + eps)


def relative_tolerance(eps: float, selectivity: float) -> float:
    return eps * (2 / selectivity - 1)


def bounds_sample(yes: float, eps: float, sigma: float) -> tuple[float, float]:
    """Where a poll over a checked sample lies."""
    return yes * (1 - eps * (2 / math.sqrt(sigma) + 1)), yes * (1 + eps)


def bounds_rung(tuples: float, population: float, eps: float, theta: float) -> tuple[float, float]:
    """Where a ladder's total lies when all of its checks passed."""
    low = (1 - 2 * eps * (1 + eps) * (1 + theta)) * tuples / (1 + theta) - 2 * eps * population / (1 + theta)
    return low, (1 + eps) * (1 + theta) * tuples


def confidence_rung(total_hat: float, population: float, eps: float, theta: float) -> tuple[float, float]:
    """What the querier knows of a total whose ladder passed its checks: the guarantee read the other way round. Without an upper
    end where the tolerances are too wide for one."""
    low = total_hat / ((1 + eps) * (1 + theta))
    room = 1 - 2 * eps * (1 + eps) * (1 + theta)
    return low, ((total_hat * (1 + theta) + 2 * eps * population) / room if room > 0 else math.inf)


def confidence_interval(y_hat: float, w_hat: float, population: float | tuple[float, float], eps: float) -> tuple[float, float]:
    """What the querier knows of Y, given that neither estimate is inflated by more than eps. population may be a range."""
    high = population[1] if isinstance(population, tuple) else population
    return y_hat / (1 + eps), high - w_hat / (1 + eps)


def complement_check(y_hat: float, w_hat: float, population: float | tuple[float, float], eps: float) -> bool:
    """Whether both sides add up to the population, within eps. Of a population range the lower end counts."""
    low = population[0] if isinstance(population, tuple) else population
    return y_hat + w_hat >= (1 - eps) * low


def compare_space(eps: float, delta: float, sigma: float, population: int) -> dict[str, float]:
    """Signed records that a poll by sketches and one by a sample take, for the same tolerance."""
    sketches = instances_for(eps, delta)
    return {"poll_witnesses": 2 * sketches * math.log2(population), "sample_records": 2 * sample_target(eps, delta, sigma) * (1 + eps)}


def message_budget(instances: int, population: int, ceil: bool = True) -> dict[str, float]:
    """Signed records that reach the querier: one side, and both sides of a verified poll."""
    levels = math.log2(population)
    one = instances * (math.ceil(levels) if ceil else levels)
    return {"one_side": one, "both_sides": 2 * one, "backhaul": population}


def break_even(instances: int, ceil: bool = False) -> float:
    """The population at which one side of a poll ships as many records as there are."""
    if ceil:
        n = 2
        while instances * math.ceil(math.log2(n)) >= n:
            n += 1
        return float(n)
    low, high = 4.0, float(instances) ** 2 + 16
    for _ in range(200):
        middle = (low + high) / 2
        low, high = (middle, high) if instances * math.log2(middle) > middle else (low, middle)
    return high


def volume_ratio(instances: int, population: int) -> float:
    return population / (instances * math.log2(population))
