"""What a signed sketch needs, whatever it summarises: a compact list of witnesses, a complement that bounds suppression, and a
reduction to the size of a population. The FM sketch, the level sample and the Bloom filter follow it."""

from __future__ import annotations

from typing import Protocol, runtime_checkable

from pyspark.sql import DataFrame

from ..spec import PollSpec
from . import estimate, membership, sample, sketch


@runtime_checkable
class SignedSketch(Protocol):
    """positions: the parts of the state that a record supports. state: these of a relation, with one exemplar each. merged:
    the state of a union. evaluated: the answer. complement_ok: whether answer and complement add up to the population."""

    def state(self, df: DataFrame) -> DataFrame: ...

    def merged(self, *states: DataFrame) -> DataFrame: ...

    def evaluated(self, state: DataFrame) -> DataFrame: ...

    def complement_ok(self, state: DataFrame, population: int) -> bool: ...


class SignedFM:
    """Counts records; each set bit of each instance has one witness."""

    def __init__(self, spec: PollSpec) -> None:
        self.spec = spec

    def state(self, df: DataFrame) -> DataFrame:
        return sketch.cells(df, self.spec)

    def merged(self, *states: DataFrame) -> DataFrame:
        return sketch.merge(*states)

    def evaluated(self, state: DataFrame) -> DataFrame:
        return estimate.estimate(sketch.bitmaps(state), self.spec.instances, bucketed=self.spec.mode == "bucketed")

    def complement_ok(self, state: DataFrame, population: int) -> bool:
        return sum(r["estimate"] for r in self.evaluated(state).collect()) >= (1 - self.spec.eps) * population


class LevelSample:
    """Samples records; every sampled record is its own witness, and its level fixes whether it may be there."""

    def __init__(self, spec: PollSpec, k: int, eps: float, sigma: float = 0.2) -> None:
        self.spec, self.k, self.eps, self.sigma = spec, k, eps, sigma

    def state(self, df: DataFrame) -> DataFrame:
        return sample.level_sample(df, self.k, self.eps, self.spec)[1]

    def merged(self, *states: DataFrame) -> DataFrame:
        # Each state holds all of its records from its cutoff on, so its least level is no lower than its cutoff; the greatest of
        # these is a cutoff from which every state is whole.
        from pyspark.sql import functions as F

        cut = [s.agg(F.min("level").alias("m")).first()["m"] for s in states]
        return sample.merged([(c, s) for c, s in zip(cut, states) if c is not None], self.k, self.eps)[1]

    def evaluated(self, state: DataFrame) -> DataFrame:
        return state

    def complement_ok(self, state: DataFrame, population: int) -> bool:
        from pyspark.sql import functions as F

        r = state.agg(F.count(F.lit(1)).alias("n"), F.min("level").alias("at")).first()
        return sample.population_check(r["n"], r["at"] or 0, population, self.eps, self.sigma)


class SignedBloom:
    """Answers membership; each set bit of both filters has one witness, and every known id must hit a filter."""

    def __init__(self, spec: PollSpec, key: str, bits: int, hashes: int) -> None:
        self.spec, self.key, self.bits, self.hashes = spec, key, bits, hashes
        self.known: DataFrame | None = None

    def state(self, df: DataFrame) -> DataFrame:
        self.known = df.select(self.key)
        return membership.bloom_bits(df, self.key, self.spec.side(), self.bits, self.hashes)

    def merged(self, *states: DataFrame) -> DataFrame:
        return membership.merge_bits(*states)

    def evaluated(self, state: DataFrame) -> DataFrame:
        return membership.hits(self.known, self.key, state, self.bits, self.hashes)

    def complement_ok(self, state: DataFrame, population: int) -> bool:
        return membership.membership_check(self.known, self.key, state, self.bits, self.hashes).isEmpty()
