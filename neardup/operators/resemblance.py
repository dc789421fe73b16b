"""Exact resemblance: the truth that estimates and filters are held against."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from neardup.operators.meet import common, meet, most_common, signatures
from neardup.operators.prefix import candidates
from neardup.operators.sets import is_packed
from neardup.plans.scratch import Scratch


def _scored(pairs: DataFrame, sets: DataFrame, id_col: str) -> DataFrame:
    size = sets.groupBy(id_col).agg(F.count(F.lit(1)).alias("n"))
    a, b = size.select(F.col(id_col).alias("a"), F.col("n").alias("na")), size.select(F.col(id_col).alias("b"), F.col("n").alias("nb"))
    uni = F.col("na") + F.col("nb") - F.col("inter")
    return pairs.join(a, "a").join(b, "b").select("a", "b", "inter", uni.alias("uni"), (F.col("inter") / uni).alias("resemblance"))


def _confirmed(pairs: DataFrame, packed: DataFrame) -> DataFrame:
    """The same as ``_scored``, of candidates and sets as sorted arrays."""
    met = meet(pairs, packed, common, ["na", "nb", "inter"])
    uni = F.col("na") + F.col("nb") - F.col("inter")
    return met.select("a", "b", "inter", uni.alias("uni"), (F.col("inter") / uni).alias("resemblance"))


def resemblance_of_pairs(sets: DataFrame, pairs: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """(a, b, inter, uni, resemblance) of given pairs; 0 where nothing is shared, absent where a set is empty."""
    if is_packed(sets):
        return _confirmed(pairs.select("a", "b"), sets.select(id_col, "fp").where(F.size("fp") > 0))
    left = pairs.select("a", "b").join(sets.select(F.col(id_col).alias("a"), "fp"), "a")
    shared = left.join(sets.select(F.col(id_col).alias("b"), "fp"), ["b", "fp"]).groupBy("a", "b").agg(F.count(F.lit(1)).alias("inter"))
    every = pairs.select("a", "b").join(shared, ["a", "b"], "left").select("a", "b", F.coalesce("inter", F.lit(0)).cast("long").alias("inter"))
    return _scored(every, sets, id_col)


def all_pairs_resemblance(sets: DataFrame, min_rho: float = 0.0, id_col: str = "doc_id") -> DataFrame:
    """All pairs that share an element, through an inverted index; elements of one set leave first."""
    live = sets.groupBy("fp").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("fp")
    held = sets.join(live, "fp", "left_semi").select(F.col(id_col).alias("id"), "fp")
    pairs = held.alias("x").join(held.alias("y"), "fp").where("x.id < y.id").groupBy(F.col("x.id").alias("a"), F.col("y.id").alias("b")).agg(F.count(F.lit(1)).alias("inter"))
    return _scored(pairs, sets, id_col).where(F.col("resemblance") > min_rho)


def brute_force(sets: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """Every pair by set operations, those with nothing in common too. Small inputs only."""
    packed = sets.groupBy(id_col).agg(F.collect_set("fp").alias("s"))
    x, y = packed.select(F.col(id_col).alias("a"), F.col("s").alias("sa")), packed.select(F.col(id_col).alias("b"), F.col("s").alias("sb"))
    inter, uni = F.size(F.array_intersect("sa", "sb")).cast("long"), F.size(F.array_union("sa", "sb")).cast("long")
    return x.crossJoin(y).where("a < b").select("a", "b", inter.alias("inter"), uni.alias("uni"), (inter / uni).alias("resemblance"))


def exact_near_duplicates(sets: DataFrame, rho0: float, id_col: str = "doc_id") -> DataFrame:
    """Pairs above ``rho0``: those that meet at the rarest elements and have near sizes, confirmed on whole sets."""
    if rho0 <= 0:
        return all_pairs_resemblance(sets, rho0, id_col)
    scratch = Scratch(sets.sparkSession, "resemblance")
    need = lambda n: np.maximum(np.ceil(rho0 * n - 1e-6), 1)
    types = dict(sets.dtypes)
    if is_packed(sets) or (types["fp"], types[id_col]) == ("bigint", "bigint"):
        packed = sets.select(id_col, "fp") if is_packed(sets) else scratch.keep(sets.groupBy(id_col).agg(F.sort_array(F.collect_set("fp")).alias("fp")))
        met = scratch.keep(candidates(packed, need, rho0))
        scratch.collect()
        some = meet(met, signatures(packed), most_common, ["na", "nb", "most"])
        some = scratch.keep(some.where(F.col("most") * (1 + rho0) > (F.col("na") + F.col("nb")) * rho0 - 1e-6).select("a", "b"))
        scratch.free(met)
        scratch.collect()
        return _confirmed(some, packed).where(F.col("resemblance") > rho0)
    packed = scratch.keep(sets.groupBy(F.col(id_col).alias("id")).agg(F.collect_set("fp").alias("s"), F.count(F.lit(1)).alias("n")))
    plain = types["fp"] == "bigint"
    met = candidates(packed.select("id", F.col("s") if plain else F.array_distinct(F.transform("s", lambda x: F.xxhash64(x))).alias("s")), need, rho0 if plain else 0.0)
    a, b = packed.select(F.col("id").alias("a"), F.col("s").alias("sa"), F.col("n").alias("na")), packed.select(F.col("id").alias("b"), F.col("s").alias("sb"), F.col("n").alias("nb"))
    scored = met.join(a, "a").join(b, "b").select("a", "b", "na", "nb", F.size(F.array_intersect("sa", "sb")).cast("long").alias("inter"))
    uni = F.col("na") + F.col("nb") - F.col("inter")
    return scored.select("a", "b", "inter", uni.alias("uni"), (F.col("inter") / uni).alias("resemblance")).where(F.col("resemblance") > rho0)
