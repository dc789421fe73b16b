"""Numbers of near sets over a small universe: equal sets are one class, classes are compared as bit strings in tiles."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from neardup.operators.resemblance import all_pairs_resemblance
from neardup.plans.scratch import Scratch

MOST_ELEMENTS = 4096  # of a universe whose sets travel as bits
CLASSES, BLOCKS = 8192, 12  # classes a block before there are more blocks, and blocks (each is sent to so many tiles)
ROWS, COLUMNS = 64, 2048


def _least(na: int, nb: np.ndarray, rho: float) -> np.ndarray:
    """The smallest intersection of sets of sizes na and nb with a resemblance over rho; one more than na where there is none."""
    out = np.full(len(nb), na + 1, np.int64)
    for k in range(na, -1, -1):
        out[(k <= nb) & (k / np.maximum(na + nb - k, 1) > rho)] = k
    return out


def near_counts(bits: np.ndarray, n: np.ndarray, other: np.ndarray, other_n: np.ndarray, copies: np.ndarray, rho: float) -> np.ndarray:
    """For each row of ``bits`` (words of 64): how many sets of ``other``, each taken ``copies`` times, have a resemblance over rho to it."""
    out = np.zeros(len(bits), np.int64)
    sizes, size_of = np.unique(n, return_inverse=True)
    wide = 64 * bits.shape[1] > 255
    order = np.lexsort((copies, other_n))
    cut = np.flatnonzero(np.diff(other_n[order], prepend=-1) | np.diff(copies[order], prepend=-1))
    mine = [np.ascontiguousarray(w) for w in bits.T]
    for a, b in zip(cut.tolist(), [*cut[1:].tolist(), len(order)]):
        na, times = int(other_n[order[a]]), int(copies[order[a]])
        least = _least(na, sizes, rho)[size_of].astype(np.uint16 if wide else np.uint8)
        for i in range(a, b, ROWS):
            some = other[order[i : min(b, i + ROWS)]]
            for j in range(0, len(bits), COLUMNS):
                common = np.bitwise_count(some[:, 0, None] & mine[0][None, j : j + COLUMNS])
                for w in range(1, len(mine)):
                    more = np.bitwise_count(some[:, w, None] & mine[w][None, j : j + COLUMNS])
                    common = common.astype(np.uint16) + more if wide else common + more
                out[j : j + COLUMNS] += times * np.add.reduce((common >= least[j : j + COLUMNS]).view(np.uint8), axis=0, dtype=np.uint8).astype(np.int64)
    return out


def _packed(place: dict, words: int):
    def run(batches):
        for batch in batches:
            column = batch.column(1)
            offsets = column.offsets.to_numpy()
            flat = column.values.to_numpy(zero_copy_only=False)[offsets[0] : offsets[-1]]
            at = np.array([place[x] for x in flat.tolist()], np.int64)
            bits = np.zeros((len(batch), words), np.uint64)
            np.bitwise_or.at(bits, (np.repeat(np.arange(len(batch)), np.diff(offsets)), at >> 6), np.uint64(1) << (at & 63).astype(np.uint64))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([r.tobytes() for r in bits], pa.binary()), batch.column(2)], names=["id", "bits", "n"])

    return run


def _words(column: pa.ChunkedArray, words: int) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint64).reshape(-1, words)


def _tile(words: int, rho: float):
    def run(mine: pa.Table, other: pa.Table) -> pa.Table:
        if not mine.num_rows or not other.num_rows:
            return pa.table({"class_id": mine.column("class_id")[:0], "links": pa.array([], pa.int64())})
        n = [t.column("n").to_numpy() for t in (mine, other)]
        links = near_counts(_words(mine.column("bits"), words), n[0], _words(other.column("bits"), words), n[1], other.column("copies").to_numpy(), rho)
        return pa.table({"class_id": mine.column("class_id"), "links": pa.array(links)})

    return run


def near_set_counts(sets: DataFrame, rho: float, id_col: str) -> DataFrame:
    """(id, class_id, links) of every set of ``sets`` (id, fp long, unique together; a row of null alone is an empty set).

    ``class_id``: the smallest id with an equal set (empty sets: their own id). ``links``: how many other ids have a set of
    resemblance over ``rho`` (0 or more), copies among them. Sets over more than MOST_ELEMENTS elements go through an inverted list.
    """
    scratch = Scratch(sets.sparkSession, "set-counts")
    kind = dict(sets.dtypes)[id_col]
    packed = scratch.keep(sets.groupBy(F.col(id_col).alias("id")).agg(F.sort_array(F.collect_set("fp")).alias("s"), F.count("fp").alias("n")))
    elements = sorted(r[0] for r in packed.select(F.explode("s")).distinct().limit(MOST_ELEMENTS + 1).collect())
    if len(elements) > MOST_ELEMENTS:
        classes = packed.withColumn("class_id", F.when(F.col("n") > 0, F.min("id").over(Window.partitionBy("s"))).otherwise(F.col("id")))
        pairs = scratch.keep(all_pairs_resemblance(sets.where("fp is not null"), rho, id_col).select("a", "b"))
        links = pairs.select(F.col("a").alias("id")).union(pairs.select("b")).groupBy("id").agg(F.count(F.lit(1)).alias("links"))
        return classes.select("id", "class_id").join(links, "id", "left").select(F.col("id").alias(id_col), "class_id", F.coalesce("links", F.lit(0)).cast("long").alias("links"))
    words = max(1, math.ceil(len(elements) / 64))
    bits = scratch.keep(packed.mapInArrow(_packed({e: i for i, e in enumerate(elements)}, words), f"id {kind}, bits binary, n long"))
    classes = scratch.keep(bits.where("n > 0").groupBy("bits", "n").agg(F.min("id").alias("class_id"), F.count("id").alias("copies")))
    blocks = min(BLOCKS, 1 + classes.count() // CLASSES)
    block = classes.withColumn("p", F.pmod(F.xxhash64("class_id"), F.lit(blocks)).cast("int"))
    every = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    mine = block.select("class_id", "bits", "n", "p", every.alias("q")).groupBy("p", "q")
    other = block.select("bits", "n", "copies", F.col("p").alias("q"), every.alias("p")).groupBy("p", "q")
    links = mine.cogroup(other).applyInArrow(_tile(words, rho), f"class_id {kind}, links long").groupBy("class_id").agg(F.sum("links").alias("links"))
    of = classes.join(links, "class_id").select("bits", "n", "class_id", (F.col("links") - F.lit(1 if rho < 1 else 0)).alias("links"))  # a set is near itself
    return bits.join(of, ["bits", "n"], "left").select(F.col("id").alias(id_col), F.coalesce("class_id", "id").alias("class_id"), F.coalesce("links", F.lit(0)).cast("long").alias("links"))
