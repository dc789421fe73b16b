"""What two rows of a table say together, for given pairs of ids: each row is sent once to each block of pairs that has it.

Pairs of one neighbourhood stand in one block, or in several if it has very many; only rows that stand in some pair are sent.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DataType, LongType, StructField, StructType

from neardup.operators.prefix import slices
from neardup.plans.scratch import Scratch

BITS = 1 << 26  # of the filter of ids, at most
BLOCK = 4000  # rows sent to a block
GROUP = 50_000  # pairs of a neighbourhood that stay together


def _bit(ids: np.ndarray, bits: int) -> np.ndarray:
    h = ids.astype(np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return ((h ^ (h >> np.uint64(32))) % np.uint64(bits)).astype(np.int64)


def _marks(bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros(bits, bool)
        for batch in batches:
            seen[_bit(batch.column(0).to_numpy(), bits)] = True
        yield pa.RecordBatch.from_arrays([pa.array([np.packbits(seen).tobytes()], pa.binary())], names=["m"])

    return run


def _listed(bits: int, marks):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.unpackbits(np.frombuffer(marks.value, np.uint8)).view(bool)
        for batch in batches:
            yield batch.filter(pa.array(seen[_bit(batch.column(0).to_numpy(), bits)]))

    return run


def _worked(work: Callable, names: list[str], whole: bool):
    kind = pa.list_(pa.int64()) if whole else pa.int64()

    def run(pairs: pa.Table, rows: pa.Table) -> pa.Table:
        pairs = pairs.drop_columns("block")
        if pairs.num_rows and rows.num_rows:
            rows = rows.combine_chunks()
            ids, values = rows.column("id").to_numpy(), rows.column("v").combine_chunks()
            values = values.chunk(0) if isinstance(values, pa.ChunkedArray) else values
            offsets = values.offsets.to_numpy().astype(np.int64)
            flat = values.values.to_numpy(zero_copy_only=False)
            order = np.argsort(ids, kind="stable")
            at = []
            for c in ("a", "b"):
                x = pairs.column(c).to_numpy()
                i = np.minimum(np.searchsorted(ids[order], x), len(ids) - 1)
                at.append(np.where(ids[order[i]] == x, order[i], -1))
            both = np.flatnonzero((at[0] >= 0) & (at[1] >= 0))
            both = both[np.argsort(at[0][both], kind="stable")]
            pairs, found = pairs.take(pa.array(both)), work(at[0][both], at[1][both], offsets, flat)
        else:
            pairs, found = pairs.slice(0, 0), [pa.array([], kind)] * len(names)
        return pa.table([*pairs.columns, *[f if isinstance(f, pa.Array) else pa.array(f, kind) for f in found]], names=[*pairs.column_names, *names])

    return run


def meet(pairs: DataFrame, rows: DataFrame, work: Callable, names: list[str], kind: DataType = LongType(), block: int | None = None, group: int | None = None) -> DataFrame:
    """``pairs`` (a, b and more, ids longs) with columns ``names``, longs or arrays of them, which ``work`` makes of the arrays of ``rows`` (id, array of longs).

    ``work`` gets the places of a's and b's rows, ascending by a's, and all rows' offsets and values. A pair without both rows is left out.
    ``rows`` is read once, ``pairs`` several times.
    """
    spark = pairs.sparkSession
    scratch, block, group = Scratch(spark, "meet"), block or BLOCK, group or GROUP
    pairs = pairs if hasattr(pairs, "_scratch_path") else scratch.keep(pairs)
    ends = pairs.select(F.col("a").alias("id"), F.col("b").alias("other")).union(pairs.select("b", "a"))
    least = scratch.keep(ends.groupBy("id").agg(F.least("id", F.min("other")).alias("m")))
    total = least.count()
    bits = min(BITS, 1 << max(10, (8 * total).bit_length()))
    of = pairs.join(least.select(F.col("id").alias("a"), F.col("m").alias("ma")), "a").join(least.select(F.col("id").alias("b"), F.col("m").alias("mb")), "b")
    grouped = scratch.keep(of.withColumn("group", F.least("ma", "mb")).drop("ma", "mb"))
    many = grouped.groupBy("group").agg(F.count(F.lit(1)).alias("c")).where(F.col("c") > group).select("group", F.ceil(F.col("c") / group).alias("parts"))
    blocks = max(spark.sparkContext.defaultParallelism, -(-total // block))
    part = F.when(F.col("parts").isNull(), 0).otherwise(F.pmod(F.xxhash64("a"), F.col("parts")))
    dealt = scratch.keep(grouped.join(many, "group", "left").withColumn("block", F.pmod(F.xxhash64("group", part), F.lit(blocks)).cast("int")).select("block", *pairs.columns))
    scratch.free(grouped)
    marks = np.zeros(bits // 8, np.uint8)
    for m in least.select("id").coalesce(8).mapInArrow(_marks(bits), "m binary").toLocalIterator():
        marks |= np.frombuffer(m["m"], np.uint8)
    scratch.free(least)
    id_col, value = rows.columns
    some = rows.select(F.col(id_col).cast("long").alias("id"), F.col(value).alias("v")).mapInArrow(_listed(bits, spark.sparkContext.broadcast(marks.tobytes())), StructType([StructField("id", LongType()), StructField("v", ArrayType(LongType()))]))
    need = dealt.select("block", F.col("a").alias("id")).union(dealt.select("block", "b")).distinct()
    sent = some.join(need, "id").select(F.col("block").alias("of"), "id", "v")
    schema = StructType([f for f in pairs.schema.fields] + [StructField(n, kind) for n in names])
    return dealt.groupBy("block").cogroup(sent.groupBy("of")).applyInArrow(_worked(work, names, kind != LongType()), schema)


def both(pairs: DataFrame, rows: DataFrame) -> DataFrame:
    """``pairs`` with the arrays of both ends, x and y, which meet in small blocks and aren't shuffled thereafter."""
    return meet(pairs, rows, _arrays, ["x", "y"], ArrayType(LongType()), 250, 2000)


def _arrays(a: np.ndarray, b: np.ndarray, offsets: np.ndarray, flat: np.ndarray) -> list[pa.Array]:
    rows = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(flat))
    return [rows.take(pa.array(a)), rows.take(pa.array(b))]


def common(a: np.ndarray, b: np.ndarray, offsets: np.ndarray, flat: np.ndarray) -> list[np.ndarray]:
    """Sizes of both sets, sorted arrays, and of what they have in common."""
    size = np.diff(offsets)
    out = np.zeros(len(a), np.int64)
    cut = np.flatnonzero(np.diff(a, prepend=-1))
    for i, j in zip(cut.tolist(), [*cut[1:].tolist(), len(a)]):
        mine = flat[offsets[a[i]] : offsets[a[i] + 1]]
        if not len(mine):
            continue
        for k in range(i, j, 256):
            parts = [flat[offsets[x] : offsets[x + 1]] for x in b[k : min(j, k + 256)].tolist()]
            theirs = np.concatenate(parts)
            held = mine[np.minimum(np.searchsorted(mine, theirs), len(mine) - 1)] == theirs
            at = np.concatenate([[0], np.cumsum(held)])
            ends = np.cumsum([len(p) for p in parts])
            out[k : k + len(parts)] = at[ends] - at[np.concatenate([[0], ends[:-1]])]
    return [size[a], size[b], out]


def _signed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches):
        column = batch.column(1)
        offsets = column.offsets.to_numpy().astype(np.int64)
        flat = column.values.to_numpy(zero_copy_only=False)[offsets[0] : offsets[-1]].astype(np.int64)
        size = np.diff(offsets)
        words = np.maximum(1 << np.ceil(np.log2(np.maximum(size, 1))).astype(np.int64), 16) // 16  # 4 to 8 bits an element
        h = flat.view(np.uint64) * np.uint64(0xD6E8FEB86659FD93)
        h = ((h ^ (h >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)) >> np.uint64(24)
        begin = np.cumsum(words) - words
        marks = np.zeros(64 * int(words.sum()), bool)
        marks[(h & np.repeat((64 * words - 1).astype(np.uint64), size)).astype(np.int64) + np.repeat(64 * begin, size)] = True
        v = np.insert(np.packbits(marks, bitorder="little").view("<i8"), begin, size)  # the size leads
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(words + 1)]), pa.int32()), pa.array(v))], names=["id", "v"])


def signatures(packed: DataFrame) -> DataFrame:
    """(id, v) of (id, array of distinct longs): the number of elements and a bit string with a bit set for each, for ``most_common``."""
    return packed.mapInArrow(_signed, "id long, v array<long>")


def most_common(a: np.ndarray, b: np.ndarray, offsets: np.ndarray, flat: np.ndarray) -> list[np.ndarray]:
    """Sizes of both sets and a bound on what they have in common, by their signatures: bits that both hold, and
    as many elements as share a bit with another one in the set that has fewer such."""
    words, out = np.diff(offsets) - 1, np.zeros(len(a), np.int64)
    n = flat[offsets[:-1]]
    x, y = np.where(words[a] <= words[b], a, b), np.where(words[a] <= words[b], b, a)
    combo = words[x] * (int(words.max(initial=0)) + 1) + words[y]
    order = np.argsort(combo, kind="stable")
    cut = np.flatnonzero(np.diff(combo[order], prepend=-1))
    for i, j in zip(cut.tolist(), [*cut[1:].tolist(), len(order)]):
        few, many = int(words[x[order[i]]]), int(words[y[order[i]]])
        step = max(1, (1 << 20) // many)
        for k in range(i, j, step):
            p = order[k : min(j, k + step)]
            s = flat[offsets[x[p]][:, None] + 1 + np.arange(few)]
            t = np.bitwise_or.reduce(flat[offsets[y[p]][:, None] + 1 + np.arange(many)].reshape(len(p), -1, few), axis=1)
            ones = lambda w: np.bitwise_count(w.view(np.uint64)).sum(axis=1, dtype=np.int64)
            out[p] = np.minimum(ones(s & t) + np.minimum(n[x[p]] - ones(s), n[y[p]] - ones(t)), np.minimum(n[x[p]], n[y[p]]))
    return [n[a], n[b], out]


def equal_places(a: np.ndarray, b: np.ndarray, offsets: np.ndarray, flat: np.ndarray) -> list[np.ndarray]:
    """Equal coordinates of arrays of one length, and that length."""
    size = np.diff(offsets)
    t = int(size[a[0]]) if len(a) else 1
    m = flat[offsets[0] : offsets[-1]].reshape(-1, t)
    same = [np.count_nonzero(m[a[i : i + 4096]] == m[b[i : i + 4096]], axis=1) for i in range(0, len(a), 4096)]
    return [np.concatenate(same) if same else np.zeros(0, np.int64), np.full(len(a), t)]


def smallest_of_both(t: int):
    """Of the t smallest distinct values of both arrays: how many both hold, and how many there are."""

    def run(a: np.ndarray, b: np.ndarray, offsets: np.ndarray, flat: np.ndarray) -> list[np.ndarray]:
        hits, joint = np.zeros(len(a), np.int64), np.zeros(len(a), np.int64)
        for k, (i, j) in enumerate(zip(a.tolist(), b.tolist())):
            v = np.sort(np.concatenate([flat[offsets[i] : offsets[i + 1]], flat[offsets[j] : offsets[j + 1]]]))
            again = v[1:] == v[:-1]  # each array's values are distinct
            first = np.concatenate([[True], ~again])
            at = np.flatnonzero(first)[:t]
            joint[k] = len(at)
            hits[k] = np.count_nonzero(np.append(again, False)[at])
        return [hits, joint]

    return run
