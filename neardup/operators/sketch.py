"""Fixed-size sketches of sets and the resemblance estimated from them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from neardup.operators.meet import equal_places, meet, smallest_of_both
from neardup.operators.sets import as_rows, is_packed

BLOCK = 100  # minima in one aggregation; wider ones leave generated code


def sketch(sets: DataFrame, family, id_col: str = "doc_id") -> DataFrame:
    """(id, sketch): the ordered minima of t permutations. One partial row a set and partition is shuffled."""
    sets, parts = as_rows(sets), []
    for lo in range(0, family.t, BLOCK):
        hi = min(family.t, lo + BLOCK)
        block = sets.groupBy(id_col).agg(*[F.min(family.column(i, "fp")).alias(f"m{i}") for i in range(lo, hi)])
        parts.append(block.select(id_col, F.array(*[F.col(f"m{i}") for i in range(lo, hi)]).alias(f"_{lo}")))
    out = parts[0]
    for p in parts[1:]:
        out = out.join(p, id_col)
    return out.select(id_col, F.concat(*[F.col(c) for c in out.columns if c.startswith("_")]).alias("sketch"))


def _image(family):
    """The images of a column's values under a family of mixing, or linear with a prime of 31 bits; none for others."""
    if hasattr(family, "image"):
        return family.image
    if getattr(family, "prime", 1 << 32) < 1 << 32:
        return lambda i, x: (F.pmod(x, F.lit(family.prime)) * F.lit(family.pairs[i][0]) + F.lit(family.pairs[i][1])) % F.lit(family.prime)
    return None


def sketch_array(fps: Column, family) -> Column:
    """The same minima from an array column, one row at a time: no shuffle and no state, for streams.

    Needs a family of mixing, or linear with a prime of 31 bits; null for an empty array.
    """
    image = _image(family)
    if image is None:
        raise ValueError("needs mixing or linear permutations of 31 bits")

    def least(i: int) -> Column:
        return F.array_min(F.transform(fps, lambda x: image(i, x)))

    return F.when(F.size(fps) > 0, F.array(*map(least, range(family.t))))


def bottom_sketch(sets: DataFrame, t: int, family, id_col: str = "doc_id") -> DataFrame:
    """(id, sketch): the t smallest images of one permutation, ascending. Sets that are arrays aren't shuffled."""
    image = _image(family)
    if is_packed(sets) and image:
        return sets.where(F.size("fp") > 0).select(id_col, F.slice(F.sort_array(F.array_distinct(F.transform("fp", lambda x: image(0, x)))), 1, t).alias("sketch"))
    sets = as_rows(sets)
    return sets.groupBy(id_col).agg(F.slice(F.array_sort(F.collect_set(family.column(0, "fp"))), 1, t).alias("sketch"))


def _met(pairs: DataFrame, sketches: DataFrame, id_col: str) -> bool:
    """Whether the ids and values are longs, so that pairs needn't be joined with their sketches."""
    kinds = {dict(pairs.dtypes)["a"], dict(pairs.dtypes)["b"], dict(sketches.dtypes)[id_col]}
    return kinds == {"bigint"} and dict(sketches.dtypes)["sketch"] == "array<bigint>"


def _paired(pairs: DataFrame, sketches: DataFrame, id_col: str) -> DataFrame:
    return pairs.join(sketches.select(F.col(id_col).alias("a"), F.col("sketch").alias("x")), "a").join(sketches.select(F.col(id_col).alias("b"), F.col("sketch").alias("y")), "b")


def estimate(pairs: DataFrame, sketches: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """``pairs`` with ``estimate``: the share of equal coordinates."""
    if _met(pairs, sketches, id_col):
        return meet(pairs, sketches.select(id_col, "sketch"), equal_places, ["_same", "_t"]).withColumn("estimate", F.col("_same") / F.col("_t")).drop("_same", "_t")
    same = F.aggregate(F.zip_with("x", "y", lambda p, q: (p == q).cast("int")), F.lit(0), lambda a, v: a + v)
    return _paired(pairs, sketches, id_col).withColumn("estimate", same / F.size("x")).drop("x", "y")


def estimate_bottom(pairs: DataFrame, sketches: DataFrame, t: int, id_col: str = "doc_id") -> DataFrame:
    """``pairs`` with ``estimate``: among the t smallest images of both, the share that both hold."""
    if _met(pairs, sketches, id_col):
        return meet(pairs, sketches.select(id_col, "sketch"), smallest_of_both(t), ["_hits", "_n"]).withColumn("estimate", F.col("_hits") / F.col("_n")).drop("_hits", "_n")
    joint = F.slice(F.array_sort(F.array_union("x", "y")), 1, t)
    return _paired(pairs, sketches, id_col).withColumn("estimate", F.size(F.array_intersect(F.array_intersect(joint, "x"), "y")) / F.size(joint)).drop("x", "y")


def merge_sketches(sketches: DataFrame, group_col: str, t: int) -> DataFrame:
    """(group, sketch) of the union of each group's sets: coordinate-wise minima."""
    mins = sketches.groupBy(group_col).agg(*[F.min(F.element_at("sketch", i + 1)).alias(f"m{i}") for i in range(t)])
    return mins.select(group_col, F.array(*[F.col(f"m{i}") for i in range(t)]).alias("sketch"))


def store_short(sketches: DataFrame, bits: int) -> DataFrame:
    """Sketches with ``bits`` low bits of each mixed minimum; unequal ones agree with chance 2^-bits."""
    return sketches.withColumn("sketch", F.transform("sketch", lambda v: F.pmod(F.conv(F.substring(F.md5(v.cast("string")), 1, 15), 16, 10).cast("long"), F.lit(1 << bits))))


def sketch_bytes(t: int, bits: int = 64) -> float:
    return t * bits / 8
