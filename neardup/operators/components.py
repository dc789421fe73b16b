"""Connected components of a link table by alternating star operations.

Every round rewrites the links: first each vertex hands its larger neighbours to the
smallest vertex it knows (large star), then each vertex hands its smaller neighbours to
the smallest of them (small star). Both are aggregations and equi-joins, so a vertex with
very many links is pre-aggregated on the map side and its join partition can be split.
Rounds end when the links are stars: no vertex has two smaller ones, no centre has one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from neardup.plans.scratch import Scratch


def _large_star(links: DataFrame) -> DataFrame:
    both = links.union(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))


def _small_star(links: DataFrame) -> DataFrame:
    least = links.groupBy("u").agg(F.min("v").alias("m"))
    moved = links.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.union(least.select("u", F.col("m").alias("v"))).distinct()


def _settled(links: DataFrame) -> bool:
    """Whether every vertex has one smaller neighbour at most, which then has none."""
    ends = links.select(F.col("u").alias("x"), F.lit(1).alias("up"), F.lit(0).alias("down")).union(links.select("v", F.lit(0), F.lit(1)))
    return not ends.groupBy("x").agg(F.sum("up").alias("up"), F.max("down").alias("down")).where("up > 1 or (up > 0 and down > 0)").take(1)


def star_components(
    links: DataFrame, src: str = "src", dst: str = "dst", vertex: str = "vertex", label: str = "label",
    scratch: Scratch | None = None, max_rounds: int = 60,
) -> DataFrame:
    """Labels every linked vertex with the smallest vertex of its component.

    Any orderable vertex type works. Self links and null ends are ignored, repeated links
    count once, an empty link table gives an empty result; unlinked vertices don't appear.
    No more than one row a round reaches the driver.
    """
    scratch = scratch or Scratch(links.sparkSession, "components")
    now = scratch.keep(
        links.where(F.col(src) != F.col(dst))
        .select(F.greatest(src, dst).alias("u"), F.least(src, dst).alias("v"))
        .distinct()
    )
    rounds = 0
    while not _settled(now):
        rounds += 1
        if rounds > max_rounds:
            raise RuntimeError(f"components did not settle in {max_rounds} rounds")
        after = scratch.keep(_small_star(_large_star(now)))
        scratch.free(now)
        now = after
    roots = now.select(F.col("v").alias(vertex), F.col("v").alias(label)).distinct()
    return now.select(F.col("u").alias(vertex), F.col("v").alias(label)).union(roots)
