"""Exact top-k search: tiled integer matrix products, partial selection, tree merge.

Vectors are packed into tiles of a fixed number of rows, queries into blocks likewise, and
tiles are dealt to shards of up to SHARD_TILES tiles. A query block is sent once to each shard,
not to each tile. Each (query block, tile) product is one BLAS call; a shard merges the k best
of its tiles before it emits them, and the lists of a query are merged by a tree of fixed
fan-in. No table is broadcast or collected; a task holds one block, one tile, their product
and the block's best lists.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from neardup.llm import kernels as K
from neardup.plans.scratch import Scratch

TILE_ROWS = 4096
BLOCK_ROWS = 1024
SHARD_TILES = 16
FAN_IN = 64
SCALE = 64


def quantised(vectors: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """(vec_id, v): components floor(64 * x) as doubles; null, NaN or infinite components drop the row."""
    x = F.col(vector_col).cast("array<double>")
    fine = x.isNotNull() & ~F.exists(x, lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf")))
    return vectors.where(F.col(id_col).isNotNull() & fine).select(
        F.col(id_col).cast("long").alias("vec_id"), F.transform(x, lambda c: F.floor(c * SCALE).cast("double")).alias("v")
    )


def _pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One row for each group of up to the batch's rows of one dimension: ids and matrix as bytes."""
    for batch in batches:
        tile, ids, lists = batch.column(0), batch.column(1).to_numpy(), batch.column(2)
        flat = lists.flatten().to_numpy(zero_copy_only=False)
        off = lists.offsets.to_numpy().astype(np.int64)
        off, n = off - off[0], np.diff(off)
        tiles = tile.to_numpy()
        order = np.lexsort((n, tiles))
        edges = np.flatnonzero((np.diff(tiles[order]) != 0) | (np.diff(n[order]) != 0)) + 1
        for rows in np.split(order, edges):
            d = int(n[rows[0]])
            m = flat[off[rows][:, None] + np.arange(d)] if d else np.zeros((len(rows), 0))
            yield pa.RecordBatch.from_pydict(
                {"tile": pa.array([int(tiles[rows[0]])], pa.int64()), "dim": pa.array([d], pa.int32()), "ids": pa.array([ids[rows].astype("<i8").tobytes()], pa.binary()), "m": pa.array([np.ascontiguousarray(m, "<f8").tobytes()], pa.binary())}
            )


def _packed(rows: DataFrame, tiles: int, salt: int) -> DataFrame:
    """Rows dealt evenly over ``tiles`` and packed, several packs a tile where it spans Arrow batches."""
    dealt = rows.select(F.pmod(F.xxhash64("vec_id", "v", F.lit(salt)), F.lit(tiles)).alias("tile"), "vec_id", "v")
    return dealt.repartition("tile").sortWithinPartitions("tile").mapInArrow(_pack, "tile long, dim int, ids binary, m binary")


def _product(q: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Exact integer inner products: BLAS where doubles hold them, else Python integers."""
    d = min(q.shape[1], c.shape[1])  # a missing component counts as 0
    q, c = q[:, :d], c[:, :d]
    bound = (np.abs(q).max(initial=0)) * (np.abs(c).max(initial=0)) * max(d, 1)
    if bound < 2**53:
        return (q @ c.T).astype(np.int64)
    whole = np.array([[int(x) for x in r] for r in q], object).reshape(q.shape) @ np.array([[int(x) for x in r] for r in c], object).reshape(c.shape).T
    return np.array([[int(x) for x in r] for r in whole], np.int64).reshape(len(q), len(c))  # raises beyond 64 bits


def _top(ids: np.ndarray, score: np.ndarray, k: int) -> np.ndarray:
    """Places of the k best scores, ties to the smaller id."""
    some = np.arange(len(score))
    if len(score) > k:
        floor = np.partition(score, len(score) - k)[len(score) - k]
        some = np.flatnonzero(score >= floor)
    return some[np.lexsort((ids[some], -score[some]))[:k]]


def _best(k: int):
    """The k best of each query of a block in a shard, whose tiles come one after the other."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, asked, held = None, None, {}

        def out():
            rows = [(seq, ids, score) for seq, (ids, score) in held.items() if len(ids)]
            if rows:
                n = [len(x[1]) for x in rows]
                yield pa.RecordBatch.from_pydict(
                    {
                        "q_pack": pa.array(np.full(sum(n), now[0])), "q_row": pa.array(np.repeat(np.array([x[0] for x in rows], np.int32), n)),
                        "query_id": pa.array(np.repeat(asked[[x[0] for x in rows]], n)), "shard": pa.array(np.full(sum(n), now[1])),
                        "vec_id": pa.array(np.concatenate([x[1] for x in rows])), "score": pa.array(np.concatenate([x[2] for x in rows]).astype(np.int64)),
                    }
                )

        for batch in batches:
            for r in batch.to_pylist():
                key = r["q_pack"], r["shard"]
                if key != now:
                    yield from out()
                    now, asked, held = key, np.frombuffer(r["q_ids"], "<i8"), {}
                ci = np.frombuffer(r["ids"], "<i8")
                q, c = np.frombuffer(r["q_m"], "<f8").reshape(len(asked), -1), np.frombuffer(r["m"], "<f8").reshape(len(ci), -1)
                for at in range(0, len(asked), 256):
                    score = _product(q[at : at + 256], c)
                    for row in range(len(score)):
                        other = ci != asked[at + row]
                        ids, s = ci[other], score[row][other]
                        pick = _top(ids, s, k)
                        ids, s = ids[pick], s[pick]
                        if at + row in held:
                            ids, s = np.concatenate((held[at + row][0], ids)), np.concatenate((held[at + row][1], s))
                            pick = _top(ids, s, k)
                            ids, s = ids[pick], s[pick]
                        held[at + row] = ids, s
        yield from out()

    return run


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 20, scratch: Scratch | None = None) -> DataFrame:
    """(query_id, rank, vec_id, score) for every row of ``queries`` against all rows of ``vectors``.

    Both come from ``quantised``. A candidate whose vec_id is the query's own is left out (with
    repeated ids: all rows of that id). Ties go to the smaller vec_id. A query row that is
    repeated gets its list once for each row. Vectors of different length are compared over
    their common components (a missing one counts as 0). Scores must fit 64 bits; larger ones
    raise. No queries or no candidates give an empty result.
    """
    spark = vectors.sparkSession
    scratch = scratch or Scratch(spark, "topk")
    tiles = int(max(1, -(-vectors.count() // TILE_ROWS)))
    blocks = int(max(1, -(-queries.count() // BLOCK_ROWS)))
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    shards = max(-(-tiles // SHARD_TILES), min(tiles, -(-parts // blocks)))  # enough tasks, few copies
    stored = scratch.keep(_packed(vectors, tiles, 1).withColumn("shard", F.pmod("tile", F.lit(shards))))
    asked = scratch.keep(_packed(queries, blocks, 2).select(F.monotonically_increasing_id().alias("q_pack"), F.col("ids").alias("q_ids"), F.col("m").alias("q_m")))
    # the stated query set against all rows, block by block: a row for each block and shard is shuffled
    spread = asked.select("*", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(shards - 1).cast("long"))).alias("shard"))
    pairs = spread.join(stored.hint("shuffle_hash"), "shard")
    lists = pairs.select("q_pack", "q_ids", "q_m", "shard", "ids", "m").mapInArrow(K.trimmed(_best(k)), "q_pack long, q_row int, query_id long, shard long, vec_id long, score long")
    while shards > FAN_IN:
        shards = -(-shards // FAN_IN)
        part = Window.partitionBy("q_pack", "q_row", "shard").orderBy(F.desc("score"), "vec_id")
        lists = lists.withColumn("shard", F.pmod("shard", F.lit(shards))).withColumn("r", F.row_number().over(part)).where(F.col("r") <= k).drop("r")
    last = Window.partitionBy("q_pack", "q_row").orderBy(F.desc("score"), "vec_id")
    return lists.withColumn("rank", F.row_number().over(last)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
