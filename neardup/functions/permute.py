"""Families of permutations of fingerprints, as column expressions."""

from __future__ import annotations

import random
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class LinearPermutations:
    """(a x + b) mod p with a not 0. p = 2^31 - 1 stays in BIGINT; 2^61 - 1 takes DECIMAL(38)."""

    t: int
    seed: int = 7
    prime: int = 2**31 - 1

    @cached_property
    def pairs(self) -> list[tuple[int, int]]:
        rng = random.Random(self.seed)
        return [(rng.randrange(1, self.prime), rng.randrange(self.prime)) for _ in range(self.t)]

    def column(self, i: int, x: str) -> Column:
        a, b = self.pairs[i]
        if self.prime < 2**32:
            return (F.pmod(F.col(x), F.lit(self.prime)) * F.lit(a) + F.lit(b)) % F.lit(self.prime)
        return F.expr(f"cast((cast(pmod({x}, {self.prime}L) as decimal(19,0)) * cast({a} as decimal(19,0)) + {b}) % {self.prime} as bigint)")

    def table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(i, a, b) for i, (a, b) in enumerate(self.pairs)], "i int, a long, b long")


@dataclass(frozen=True)
class MixPermutations:
    """Seeded 64-bit mixing; for a fixed i a bijection on longs. Whole-stage code."""

    t: int
    seed: int = 7

    def image(self, i: int, x: Column) -> Column:
        return F.xxhash64(x, F.lit(self.seed * 1_000_003 + i))

    def column(self, i: int, x: str) -> Column:
        return self.image(i, F.col(x))


@dataclass(frozen=True)
class UniformPermutations:
    """Uniform random permutations of a small universe [0, n)."""

    n: int
    t: int
    seed: int = 7

    @cached_property
    def images(self) -> list[list[int]]:
        rng = random.Random(self.seed)
        return [rng.sample(range(self.n), self.n) for _ in range(self.t)]

    def column(self, i: int, x: str) -> Column:
        return F.element_at(F.array(*map(F.lit, self.images[i])), F.col(x).cast("int") + 1).cast("long")
