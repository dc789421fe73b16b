"""Mixing sources to target weights by temperature, in DataFrame functions only.

A source of token share p gets weight p^x / sum of p^x. The exponent x in [0, 1] is bisected:

* ``entropy``: the smallest change that brings the weights' entropy (bits) to a target;
* ``repetition``: the flattest mixture in which no source is repeated more than
  ``max_epochs`` times while the least repeated one is read once.

Weights become token budgets. ``budget`` is a number of tokens, or None for the smallest one
that reads every source at least once (nothing is dropped then). A source's budget is spent
in epochs; each epoch is a fresh permutation of its documents by a hash, cut into blocks of
about ``BLOCK_TOKENS`` tokens. Whole blocks are taken while they fit and the last block is cut at the
budget, so only block totals are ordered together and no task sees a whole source.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from neardup.llm.rows import carried, quoted
from neardup.plans.scratch import Scratch

BLOCK_TOKENS = 1 << 18
MAX_BLOCKS = 1 << 16  # of a source in an epoch
WORD = r"[^\x20\x09-\x0D]+"
MAX_SOURCES = 100_000


def token_count(text: str):
    """Words of a text; a document without any counts as one token, so that it can be dealt."""
    return F.greatest(F.regexp_count(F.coalesce(F.col(text).cast("string"), F.lit("")), F.lit(WORD)).cast("long"), F.lit(1).cast("long"))


def entropy(weights: list[float]) -> float:
    return -sum(w * math.log2(w) for w in weights if w > 0)


def tempered(shares: list[float], exponent: float) -> list[float]:
    raw = [s**exponent for s in shares]
    total = sum(raw)
    return [r / total for r in raw]


def solve(shares: list[float], mode: str, target: float) -> float:
    """The exponent; both measures fall or rise monotonically with it."""
    def flat_enough(x: float) -> bool:
        w = tempered(shares, x)
        if mode == "entropy":
            return entropy(w) >= target
        ratio = [a / s for a, s in zip(w, shares)]
        return max(ratio) / min(ratio) > target

    if mode not in ("entropy", "repetition"):
        raise ValueError("mode is entropy or repetition")
    if not flat_enough(0.0):
        return 0.0  # even the flattest mixture stays below the target
    if flat_enough(1.0):
        return 1.0
    lo, hi = 0.0, 1.0
    for _ in range(80):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if flat_enough(mid) else (lo, mid)
    return lo if mode == "entropy" else hi


def plan(totals: dict[str | None, int], mode: str, target: float, budget: int | None) -> list[tuple]:
    """(source, tokens, weight, budget) by source; the table of sources is the only driver work."""
    names = sorted(totals, key=lambda s: (s is None, s or ""))
    whole = sum(totals.values())
    if not whole:
        return []
    shares = [totals[s] / whole for s in names]
    weights = tempered(shares, solve(shares, mode, target))
    if budget is None:
        k = min(range(len(names)), key=lambda i: weights[i] / shares[i])
        scale = totals[names[k]] / weights[k]
    else:
        scale = budget
    spend = [int(round(w * scale)) for w in weights]
    if budget is None:
        spend = [max(b, totals[s]) for b, s in zip(spend, names)]
    return [(s, totals[s], w, b) for s, w, b in zip(names, weights, spend)]


def mix(docs: DataFrame, mode: str = "repetition", target: float = 2.0, budget: int | None = None, seed: int = 11, scratch: Scratch | None = None) -> DataFrame:
    """``docs`` with ``n_tokens``, ``epoch`` (int, from 0), ``block`` (int) and ``rank`` (int, from 1, in the block).

    A row appears once for each epoch that reaches it; reading by epoch, block and rank gives
    the mixture's order. A null source is a source of its own; a text without words (or null)
    counts as one token. Order follows a hash of doc_id and text, so it doesn't depend on
    partitioning; equal rows are dealt one after the other and stay separate. The document that
    crosses a budget is still read. Columns named like the four new ones are replaced; other
    names are free. An empty table gives an empty result.
    """
    spark = docs.sparkSession
    scratch = scratch or Scratch(spark, "mixing")
    given = [c for c in docs.columns if c.lower() not in ("n_tokens", "epoch", "block", "rank")]
    text = F.col("text").cast("string")
    sized = carried(docs.select(*map(quoted, given)), n_tokens=token_count("text"), _id=F.xxhash64(F.col("doc_id").cast("string"), text), _source=F.col("source").cast("string"))
    slim = scratch.keep(sized.select("_id", "_source", "n_tokens"))
    totals = {r["_source"]: r["n"] for r in slim.groupBy("_source").agg(F.sum("n_tokens").alias("n")).limit(MAX_SOURCES + 1).collect()}
    if len(totals) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources")
    planned = plan(totals, mode, target, budget) or [("", 1, 1.0, 1)]
    budgets = spark.createDataFrame(
        [(s, n, b, int(min(MAX_BLOCKS, max(1, -(-n // BLOCK_TOKENS))))) for s, n, _, b in planned], "_name string, _total long, _budget long, _blocks int"
    )

    def epochs(rows: DataFrame) -> DataFrame:
        """One row for each epoch that may reach the row; the last one may be cut."""
        rows = rows.join(F.broadcast(budgets), F.col("_source").eqNullSafe(F.col("_name")))  # MAX_SOURCES rows at most
        last = F.greatest(F.ceil(F.col("_budget") / F.col("_total")).cast("int"), F.lit(1)) - 1
        rows = rows.withColumn("epoch", F.explode(F.sequence(F.lit(0), last)))
        h = F.xxhash64("_id", "epoch", F.lit(seed))
        return rows.withColumns({"_h": h, "block": F.pmod(F.shiftright(h, 20), F.col("_blocks")).cast("int"), "_left": F.col("_budget") - F.col("_total") * F.col("epoch")})

    blocks = epochs(slim).groupBy("_source", "epoch", "block").agg(F.sum("n_tokens").alias("_n"), F.max("_left").alias("_left"))
    before = Window.partitionBy("_source", "epoch").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)  # MAX_BLOCKS rows at most
    room = blocks.withColumn("_room", F.col("_left") - F.coalesce(F.sum("_n").over(before), F.lit(0)))
    room = scratch.keep(room.where("_room > 0").select(F.col("_source").alias("_s"), F.col("epoch").alias("_e"), F.col("block").alias("_b"), "_room"))
    rows = epochs(sized).join(room, F.col("_source").eqNullSafe(F.col("_s")) & (F.col("epoch") == F.col("_e")) & (F.col("block") == F.col("_b")))
    inside = Window.partitionBy("_source", "epoch", "block").orderBy("_h", "_id", "n_tokens")
    rows = rows.withColumns({"rank": F.row_number().over(inside), "_upto": F.sum("n_tokens").over(inside.rowsBetween(Window.unboundedPreceding, 0))})
    return rows.where(F.col("_upto") - F.col("n_tokens") < F.col("_room")).select(*[F.col("row")[c].alias(c) for c in given], "n_tokens", "epoch", "block", "rank")
