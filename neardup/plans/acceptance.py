"""The filter's acceptance as a function of resemblance, and choosing its parameters."""

from __future__ import annotations

import math
from fractions import Fraction

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def group_probability(rho: float, s: int) -> float:
    """Chance that all s coordinates of a group agree."""
    return rho**s


def tag_probability(rho: float, s: int, p_f: float = 0.0, mode: str = "exact") -> float:
    """Chance that two tags agree, with collision probability p_f; ``printed`` adds (clipped at 1)."""
    g = rho**s
    if mode == "printed":
        return min(1.0, g + p_f)
    if mode != "exact":
        raise ValueError("mode is printed or exact")
    return g + (1 - g) * p_f


def acceptance(k: int, s: int, r: int, rho: float, p_f: float = 0.0, mode: str = "exact") -> float:
    """Chance of at least r equal groups of k."""
    g = tag_probability(rho, s, p_f, mode)
    return sum(math.comb(k, i) * g**i * (1 - g) ** (k - i) for i in range(r, k + 1))


def acceptance_column(k: int, s: int, r: int, rho: Column) -> Column:
    """The same in generated code, binomials as literals."""
    g = F.pow(rho, F.lit(float(s)))
    out = F.lit(0.0)
    for i in range(r, k + 1):
        out = out + F.lit(float(math.comb(k, i))) * F.pow(g, F.lit(float(i))) * F.pow(1 - g, F.lit(float(k - i)))
    return out


def acceptance_curve(spark: SparkSession, k: int = 6, s: int = 14, r: int = 2, points: int = 101) -> DataFrame:
    """(rho, p, log10_p) at evenly spaced resemblances; the logarithm of 0 is null."""
    return acceptance_at(spark.range(points).select((F.col("id") / (points - 1)).alias("rho")), k, s, r)


def acceptance_at(rows: DataFrame, k: int = 6, s: int = 14, r: int = 2) -> DataFrame:
    """The same at the resemblances of ``rows`` (column rho)."""
    p = acceptance_column(k, s, r, F.col("rho"))
    return rows.select("rho", p.alias("p"), F.when(p > 0, F.log10(p)).alias("log10_p"))


def miss_probability(k: int, s: int, r: int, rho: float) -> float:
    """Bound on the chance to miss a pair of at least this resemblance."""
    return 1 - acceptance(k, s, r, rho)


def false_accept_probability(k: int, s: int, r: int, rho: float) -> float:
    """Bound on the chance to accept a pair of at most this resemblance."""
    return acceptance(k, s, r, rho)


def solve(k: int, s: int, r: int, level: float) -> float:
    """The resemblance accepted with probability ``level``."""
    lo, hi = 0.0, 1.0
    for _ in range(100):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if acceptance(k, s, r, mid) < level else (lo, mid)
    return (lo + hi) / 2


def half_point(k: int, s: int, r: int) -> float:
    return solve(k, s, r, 0.5)


def transition_width(k: int, s: int, r: int) -> float:
    """From 5 % to 95 % acceptance."""
    return solve(k, s, r, 0.95) - solve(k, s, r, 0.05)


def _integral(k: int, s: int, r: int, x: Fraction) -> Fraction:
    """Exact integral of the acceptance polynomial from 0 to x."""
    out = Fraction(0)
    for i in range(r, k + 1):
        for j in range(k - i + 1):
            power = s * (i + j)
            out += math.comb(k, i) * math.comb(k - i, j) * (-1) ** j * x ** (power + 1) / (power + 1)
    return out


def total_error(k: int, s: int, r: int, rho0: float) -> float:
    """Both error areas around a threshold, for uniformly distributed resemblance."""
    x = Fraction(rho0)
    return float(_integral(k, s, r, x) + (1 - x) - (_integral(k, s, r, Fraction(1)) - _integral(k, s, r, x)))


def best_threshold(k: int, s: int, r: int, steps: int = 1000) -> float:
    return min((i / steps for i in range(steps + 1)), key=lambda x: total_error(k, s, r, x))


def suggest_min_shared(k: int, s: int, rho0: float) -> dict[str, float]:
    """The count rule k rho0^s with its integer neighbours (1 to k)."""
    x = k * rho0**s
    clip = lambda v: max(1, min(k, v))
    return {"value": x, "floor": clip(math.floor(x)), "round": clip(round(x)), "ceil": clip(math.ceil(x))}


def suggest_group_size(rho0: float) -> float:
    """Group size at which rho^s is steepest at rho0."""
    return 1 / math.log(1 / rho0)


def threshold_for_group_size(s: float) -> float:
    return math.exp(-1 / s)


def ideal(rho: float, rho0: float) -> float:
    return float(rho >= rho0)


def search_filters(
    spark: SparkSession, rho_lo: float = 0.77, rho_hi: float = 0.975, max_fn: float = 0.02, max_fp: float = 0.02, max_bytes: int = 96, max_permutations: int = 120,
    max_k: int = 12, max_s: int = 30, max_r: int = 3, sizes: DataFrame | None = None,
) -> DataFrame:
    """(k, s, r, bytes, permutations, miss, false_accept) of the filters within all bounds.

    k, s and r are whole numbers from 1, or those that ``sizes`` (column n, each once) holds.
    """
    if sizes is None:
        sizes = spark.range(1, max(max_k, max_s, max_r) + 1).select(F.col("id").cast("int").alias("n"))
    upto = lambda c, most: sizes.where((F.col("n") >= 1) & (F.col("n") <= most)).select(F.col("n").alias(c))
    grid = upto("k", max_k).crossJoin(upto("s", max_s)).crossJoin(upto("r", max_r))
    grid = grid.where((F.col("r") <= F.col("k")) & (8 * F.col("k") <= max_bytes) & (F.col("k") * F.col("s") <= max_permutations))

    def tail(rho: float) -> Column:
        g = F.pow(F.lit(rho), F.col("s"))
        terms = F.transform(F.sequence(F.col("r"), F.col("k")), lambda i: F.expr("factorial(k)") / (F.factorial(i) * F.factorial(F.col("k") - i)) * F.pow(g, i) * F.pow(1 - g, F.col("k") - i))
        return F.aggregate(terms, F.lit(0.0), lambda a, x: a + x)

    out = grid.select("k", "s", "r", (8 * F.col("k")).alias("bytes"), (F.col("k") * F.col("s")).alias("permutations"), (1 - tail(rho_hi)).alias("miss"), tail(rho_lo).alias("false_accept"))
    return out.where((F.col("miss") <= max_fn) & (F.col("false_accept") <= max_fp))
