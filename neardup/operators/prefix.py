"""Candidate pairs of sets that must overlap much: they meet at their rarest elements.

All sets are ordered by one order of elements, rare ones first. Two sets with at least ``o`` elements
in common share one among the first n - o + 1 of each, so only those are paired. The order follows
counts of hash buckets, so no table of elements is made; any order keeps every pair.

What is shuffled travels as packed planes of bytes: four bytes of an element's hash beyond its part, one of the set's size, and
of the id what differs among ids. Equal hashes of different elements only make more candidates.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BUCKETS = 1 << 16
PART = 1 << 21  # elements or pairs of a part
STEP = 1 << 20  # pairs made at once
SLICE = 1 << 19  # elements sorted at once, or those of one set
_GROWTH = np.log(1.05)  # of a size class
_ODD = np.uint64(0x9E3779B97F4A7C15)


def _hashed(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Elements of all rows of a batch, their hashes, and where each row begins."""
    column = batch.column(1)
    offsets = column.offsets.to_numpy().astype(np.int64)
    flat = column.values.to_numpy(zero_copy_only=False)[offsets[0] : offsets[-1]].astype(np.int64)
    h = flat.view(np.uint64) * _ODD
    h = (h ^ (h >> np.uint64(29))) * _ODD
    return flat, h, offsets - offsets[0]


def slices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The same rows (id, array) in batches of at most SLICE elements, or of one row."""
    for batch in batches:
        offsets, i = batch.column(1).offsets.to_numpy(), 0
        while i < len(batch):
            j = max(i + 1, int(np.searchsorted(offsets, int(offsets[i]) + SLICE, "right")) - 1)
            yield batch.slice(i, j - i)
            i = j


def _counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    n = np.zeros(BUCKETS, np.int64)
    for batch in slices(batches):
        n += np.bincount((_hashed(batch)[1] >> np.uint64(48)).astype(np.int64), minlength=BUCKETS)
    some = np.flatnonzero(n)
    yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(n[some])], names=["bucket", "n"])


def _rarest(counts, required: Callable[[np.ndarray], np.ndarray]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            flat, h, at = _hashed(batch)
            size = np.diff(at)
            row = np.repeat(np.arange(len(size)), size)
            order = np.lexsort((flat, h, counts.value[(h >> np.uint64(48)).astype(np.int64)], row))
            place = np.arange(len(flat)) - np.repeat(at[:-1], size)
            some = np.flatnonzero(place <= np.repeat(size - required(size), size))
            of = row[some]  # rows stay together in this order
            yield pa.RecordBatch.from_arrays([pa.array(flat[order[some]]), batch.column(0).take(pa.array(of)), pa.array(size[of])], names=["e", "id", "n"])

    return run


def _planes(column: np.ndarray) -> bytes:
    """The bytes of all longs, the lowest ones of all first, so that equal high bytes compress."""
    return np.ascontiguousarray(column.astype("<i8").view(np.uint8).reshape(-1, 8).T).tobytes()


def _longs(planes: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(planes, np.uint8).reshape(8, -1).T).reshape(-1).view("<i8")


def _of_part(part: np.ndarray, parts: int) -> Iterator[tuple[int, int, int]]:
    """(part, begin, end) of an ascending array of parts."""
    ends = np.searchsorted(part, np.arange(parts + 1))
    return ((p, int(ends[p]), int(ends[p + 1])) for p in range(parts) if ends[p] < ends[p + 1])


def _dealt(counts, required: Callable[[np.ndarray], np.ndarray], parts: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            flat, h, at = _hashed(batch)
            size = np.diff(at)
            row = np.repeat(np.arange(len(size)), size)
            order = np.lexsort((flat, h, counts.value[(h >> np.uint64(48)).astype(np.int64)], row))
            place = np.arange(len(flat)) - np.repeat(at[:-1], size)
            some = np.flatnonzero(place <= np.repeat(size - required(size), size))
            of, h = row[some], h[order[some]]
            part = ((h >> np.uint64(32)) % np.uint64(parts)).astype(np.int64)
            ids, classes = batch.column(0).to_numpy(), np.minimum(np.log(np.maximum(size, 1)) / _GROWTH, 255).astype(np.uint8)
            order = np.argsort(part, kind="stable")
            part, of, key = part[order], of[order], h[order].astype(np.uint32)
            rows = [(p, key[i:j].tobytes(), classes[of[i:j]].tobytes(), _planes(ids[of[i:j]])) for p, i, j in _of_part(part, parts)]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate((pa.int32(), pa.binary(), pa.binary(), pa.binary()))], names=["part", "key", "class", "id"])

    return run


def _by_part(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[list[bytes]]]]:
    """The blobs of one part after the other, of rows that stand by part."""
    now, held = None, []
    for batch in batches:
        for part, *blobs in zip(*[c.to_pylist() for c in batch.columns]):
            if part != now:
                if held:
                    yield now, held
                now, held = part, []
            held.append(blobs)
    if held:
        yield now, held


def _paired(ratio: float, parts: int):
    most = 256 if ratio <= 0 else int(np.log(1 / ratio) / _GROWTH) + 1

    def pairs_of(held) -> Iterator[np.ndarray]:
        key = np.concatenate([np.frombuffer(x[0], np.uint32) for x in held])
        kind = np.concatenate([np.frombuffer(x[1], np.uint8) for x in held]).astype(np.int16)
        ids = np.concatenate([_longs(x[2]) for x in held])
        held.clear()
        order = np.argsort(key, kind="stable")
        key = key[order]
        cut = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        run = np.diff(np.append(cut, len(key)))
        live = np.repeat(run > 1, run)
        order, run = order[live], run[run > 1]
        kind, ids = kind[order], ids[order]
        later = np.repeat(np.cumsum(run), run) - np.arange(len(ids)) - 1  # members of the run that follow
        ends = np.cumsum(later)
        i = 0
        while i < len(ids):
            done = ends[i - 1] if i else 0
            j = max(i + 1, int(np.searchsorted(ends, done + STEP, "right")))
            for c in range(0, int(later[i:j].max(initial=0)), STEP):  # a lone row with more pairs than a step holds
                n = np.clip(later[i:j] - c, 0, STEP)
                x = np.repeat(np.arange(i, j), n)
                y = x + 1 + c + np.arange(len(x)) - np.repeat(np.cumsum(n) - n, n)
                near = (np.abs(kind[x] - kind[y]) <= most) & (ids[x] != ids[y])
                x, y = ids[x[near]], ids[y[near]]
                yield np.stack([np.minimum(x, y), np.maximum(x, y)])
            i = j

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, held in _by_part(batches):
            waiting = [np.zeros((2, 0), np.int64)]
            for more in pairs_of(held):
                waiting.append(_distinct(more))
                if sum(w.shape[1] for w in waiting) > PART:
                    waiting = [_distinct(np.concatenate(waiting, axis=1))]
                    if waiting[0].shape[1] > PART // 2:
                        yield from _sent(waiting.pop(), parts)
            if waiting:
                yield from _sent(_distinct(np.concatenate(waiting, axis=1)), parts)

    return run


def _distinct(pairs: np.ndarray) -> np.ndarray:
    a, b = pairs
    order = np.lexsort((b, a))
    a, b = a[order], b[order]
    first = np.concatenate([[True], (a[1:] != a[:-1]) | (b[1:] != b[:-1])])[: len(a)]
    return np.stack([a[first], b[first]])


def _sent(found: np.ndarray, parts: int) -> Iterator[pa.RecordBatch]:
    """Ascending pairs by hash of the first: differences of both ids, as planes."""
    if not found.shape[1]:
        return
    part = ((found[0].view(np.uint64) * _ODD >> np.uint64(32)) % np.uint64(parts)).astype(np.int64)
    order = np.argsort(part, kind="stable")
    part, (a, b) = part[order], found[:, order]
    rows = [(p, _planes(np.diff(a[i:j], prepend=0)), _planes(b[i:j] - a[i:j])) for p, i, j in _of_part(part, parts)]
    yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate((pa.int32(), pa.binary(), pa.binary()))], names=["part", "a", "b"])


def _once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    def flushed(found: np.ndarray) -> Iterator[pa.RecordBatch]:
        for i in range(0, found.shape[1], 1 << 16):
            yield pa.RecordBatch.from_arrays([pa.array(c[i : i + (1 << 16)]) for c in found], names=["a", "b"])

    for _, held in _by_part(batches):
        found, waiting, n = np.zeros((2, 0), np.int64), [], 0
        for x, y in held:
            a = np.cumsum(_longs(x))
            waiting.append(np.stack([a, a + _longs(y)]))
            n += len(a)
            if n > PART:
                found, waiting, n = _distinct(np.concatenate([found, *waiting], axis=1)), [], 0
        yield from flushed(_distinct(np.concatenate([found, *waiting], axis=1)))


def candidates(sets: DataFrame, required: Callable[[np.ndarray], np.ndarray], ratio: float = 0.0) -> DataFrame:
    """(a, b), a < b, distinct: among them all pairs of ``sets`` (id, array of distinct longs) with
    ``required(n)`` common elements or more, n the size of either, and sizes within ``ratio``. ``sets`` is read twice."""
    spark = sets.sparkSession
    seen = sets.mapInArrow(_counts, "bucket long, n long").groupBy("bucket").agg(F.sum("n").alias("n")).toArrow()  # BUCKETS rows at most
    counts = np.zeros(BUCKETS, np.int64)
    counts[seen.column(0).to_numpy()] = seen.column(1).to_numpy()
    kind = sets.schema[0].dataType.simpleString()
    if kind == "bigint":
        parts = max(spark.sparkContext.defaultParallelism, int(-(-counts.sum() // PART)))
        dealt = sets.mapInArrow(_dealt(spark.sparkContext.broadcast(counts), required, parts), "part int, key binary, class binary, id binary")
        met = dealt.repartition(parts, "part").sortWithinPartitions("part").mapInArrow(_paired(ratio, parts), "part int, a binary, b binary")
        return met.repartition(parts, "part").sortWithinPartitions("part").mapInArrow(_once, "a long, b long")
    listed = sets.mapInArrow(_rarest(spark.sparkContext.broadcast(counts), required), f"e long, id {kind}, n long")
    near = (F.col("x.e") == F.col("y.e")) & (F.col("x.id") < F.col("y.id")) & (F.least("x.n", "y.n") >= ratio * F.greatest("x.n", "y.n"))
    return listed.alias("x").join(listed.alias("y"), near).select(F.col("x.id").alias("a"), F.col("y.id").alias("b")).distinct()
