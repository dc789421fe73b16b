"""Exact uniform shuffle into shards by a hypergeometric communication matrix.

1. Rows fall into blocks by a hash of the row.
2. For each block, the number of its rows that go to each shard is drawn from the
   multivariate hypergeometric law given the room left in the shards. Row sums are the block
   sizes, column sums the shard sizes, so every shard gets its exact size: counts are at
   most one apart (law ``rows``).
3. Each block is permuted locally; its first rows go to shard 0, the next to shard 1, ...
4. Rows are exchanged and each shard is permuted again. The second permutation is the order
   of a fresh hash, cut into slices by its leading bits, so a shard of any size is ordered
   by many tasks; slice offsets make the slots gapless.

The number of blocks and slices has a fixed limit, so the matrix drawn on the driver and
the tables broadcast have a proven size. All row work is DataFrame functions.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from neardup.llm.rows import carried, quoted
from neardup.plans.scratch import Scratch

MAX_BLOCKS = 8192
MAX_CELLS = 1 << 22  # blocks times shards
BLOCK_ROWS = 4096
_NUMPY_LIMIT = 10**9  # the library's sampler takes populations below this


def _hypergeometric(rng: np.random.Generator, good: int, bad: int, drawn: int) -> int:
    """One exact draw; beyond the library's limit by inversion around the mode."""
    if good + bad < _NUMPY_LIMIT:
        return int(rng.hypergeometric(good, bad, drawn))
    lo, hi = max(0, drawn - bad), min(good, drawn)
    if lo == hi:
        return lo
    mode = min(max((drawn + 1) * (good + 1) // (good + bad + 2), lo), hi)
    share = good / (good + bad)
    reach = int(14 * np.sqrt(drawn * share * (1 - share) + 1)) + 20
    k = np.arange(max(lo, mode - reach), min(hi, mode + reach) + 1, dtype=np.float64)
    step = np.log(good - k[:-1]) + np.log(drawn - k[:-1]) - np.log(k[1:]) - np.log(bad - drawn + k[1:])
    mass = np.concatenate(([0.0], np.cumsum(step)))
    cdf = np.cumsum(np.exp(mass - mass.max()))
    return int(k[np.searchsorted(cdf, rng.random() * cdf[-1], "right").clip(0, len(k) - 1)])


def communication_matrix(block_rows: list[int], shards: int, seed: int) -> np.ndarray:
    """counts[b, s]: rows of block b that go to shard s; columns sum to sizes at most one apart."""
    rng = np.random.default_rng(seed)
    total = sum(block_rows)
    room = np.array([total // shards + (s < total % shards) for s in range(shards)], dtype=np.int64)
    out = np.zeros((len(block_rows), shards), np.int64)
    for b, n in enumerate(block_rows):
        left, rest = int(n), int(room.sum())
        for s in range(shards):
            rest -= int(room[s])
            out[b, s] = _hypergeometric(rng, int(room[s]), rest, left) if left else 0
            left -= int(out[b, s])
        room -= out[b]
    return out


def shuffle_into_shards(rows: DataFrame, key: list[str], shards: int, seed: int = 7, scratch: Scratch | None = None) -> DataFrame:
    """``rows`` with columns ``shard`` (int, from 0) and ``slot`` (long, gapless from 0 in each shard).

    ``key`` names the columns whose values identify a row; they alone decide its place, so the
    result doesn't depend on partitioning. Rows equal in all of them are interchangeable; nulls
    are values like others. Copies of a text are dealt like any rows. Other columns pass through
    (a clashing ``shard`` or ``slot`` is replaced). An empty table gives an empty result.
    """
    spark = rows.sparkSession
    scratch = scratch or Scratch(spark, "shards")
    given = [c for c in rows.columns if c.lower() not in ("shard", "slot")]
    keyed = carried(rows.select(*map(quoted, given)), **{f"k{i}": quoted(c) for i, c in enumerate(key)})
    key = [f"k{i}" for i in range(len(key))]
    rows = scratch.keep(keyed)
    total = rows.count()
    blocks = int(min(MAX_BLOCKS, max(1, MAX_CELLS // shards), max(16, -(-total // BLOCK_ROWS))))
    slices = int(min(MAX_BLOCKS, max(4, -(-total // (BLOCK_ROWS * shards)))))
    bits = 40

    spot = F.xxhash64(*key, F.lit(seed))
    placed = rows.select("*", F.pmod(spot, F.lit(blocks)).cast("int").alias("_block"), F.xxhash64(*key, F.lit(seed + 1)).alias("_h1"), F.xxhash64(*key, F.lit(seed + 2)).alias("_h2"))
    have = dict.fromkeys(range(blocks), 0)
    have.update((r["_block"], r["n"]) for r in placed.groupBy("_block").agg(F.count(F.lit(1)).alias("n")).toLocalIterator())  # MAX_BLOCKS at most
    matrix = communication_matrix([have[b] for b in range(blocks)], shards, seed)
    upto = spark.createDataFrame(
        [(b, row) for b, row in enumerate(np.cumsum(matrix, axis=1).tolist())], "_block int, _upto array<bigint>"
    )
    local = placed.withColumn("_rank", F.row_number().over(Window.partitionBy("_block").orderBy("_h1", *key)).cast("long"))
    dealt = local.join(F.broadcast(upto), "_block").withColumn("shard", F.size(F.filter("_upto", lambda c: c < F.col("_rank"))))
    dealt = dealt.withColumn("_slice", (F.shiftrightunsigned("_h2", 64 - bits) * F.lit(slices) / F.lit(1 << bits)).cast("int"))
    read = rows
    dealt = scratch.keep(dealt.drop("_block", "_h1", "_upto", "_rank"))
    scratch.free(read)

    counts = dealt.groupBy("shard", "_slice").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("shard").orderBy("_slice").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("shard", "_slice", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("_base"))  # shards * MAX_BLOCKS rows at most
    inside = F.row_number().over(Window.partitionBy("shard", "_slice").orderBy("_h2", *key))
    return dealt.withColumn("_in", inside).join(F.broadcast(offsets), ["shard", "_slice"]).withColumn("slot", F.col("_base") + F.col("_in") - 1).select(*[F.col("row")[c].alias(c) for c in given], "shard", "slot")


def measured(docs: DataFrame) -> DataFrame:
    """(doc_id, size, text_crc32): UTF-8 bytes of the text plus 16, and its unsigned CRC-32; null: no bytes."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.select("doc_id", (F.octet_length(text).cast("long") + 16).alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
