"""Document fingerprints from Lempel-Ziv phrases.

A text's UTF-8 bytes are parsed into phrases, each the longest known one and one byte more.
The set of phrases is hashed, and the ``SKETCH`` smallest hashes are the fingerprint. The
likeness of two fingerprints estimates the resemblance of the phrase sets: among the
smallest hashes of both together, the share that both hold. It is exact for sets that fit.

Phrase sets are closed under prefixes, so the longest known phrase is found by walking from
the last phrase's length instead of byte by byte. The dictionary grows
with its text, to the end, and is freed after it.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from neardup.llm import kernels as K

SKETCH = 64
MAX_RANGES = 1 << 14
SAMPLED = 32  # keys a range that its bounds are taken from


def parse(data: bytes, at: int, known: set[bytes]) -> list[int]:
    """Ends of the phrases from ``at`` on; ``known`` gains them."""
    ends, n, length = [], len(data), 3
    put, add = ends.append, known.add
    while at < n:
        end = at + length
        if end > n:
            end = n
        if data[at:end] in known:
            end += 1
            while end <= n and data[at:end] in known:
                end += 1
            if end > n:
                end = n
        else:
            end -= 1
            while end > at and data[at:end] not in known:
                end -= 1
            end += 1
        add(data[at:end])
        put(end)
        length = end - at
        at = end
    return ends


def _smallest(hashes: np.ndarray) -> np.ndarray:
    """The sketch: the smallest distinct 32-bit hashes."""
    h = hashes >> np.uint64(32)
    if len(h) > 4 * SKETCH:
        h = np.partition(h, 2 * SKETCH)[: 2 * SKETCH + 1]
    out = np.unique(h)
    return out[:SKETCH] if len(out) >= SKETCH or len(hashes) <= 4 * SKETCH else np.unique(hashes >> np.uint64(32))[:SKETCH]


def sketch(data: bytes, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Sketch of the phrases data[begin:end]."""
    if not len(begin):
        return np.zeros(0, np.uint64)
    return _smallest(K.span_hash(K.prefix_hash(np.frombuffer(data, np.uint8)), begin, end))


def to_text(fingerprint: np.ndarray) -> str:
    """Eight lower-case hex digits a hash, ascending."""
    return fingerprint.astype(">u4").tobytes().hex()


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    """Estimated resemblance of two phrase sets (0 to 1); of two empty ones 1, of one empty one 0."""
    if not len(a) or not len(b):
        return float(len(a) == len(b))
    joint = np.union1d(a, b)[:SKETCH]
    both = np.intersect1d(a, b, assume_unique=True)
    return float(np.searchsorted(both, joint[-1], "right")) / len(joint)


def _of(text: str) -> tuple[bytes, np.ndarray, np.ndarray]:
    data = text.encode()
    ends = np.array(parse(data, 0, set()), np.int64)
    begin = np.concatenate(([0], ends[:-1])) if len(ends) else ends
    return data, ends, sketch(data, begin, ends)


def fingerprints(docs: DataFrame, columns: list[str]) -> DataFrame:
    """``columns`` of every row with ``fingerprint``; equal texts have equal ones, a null or empty text an empty one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [to_text(_of(t.as_py() or "")[2]) for t in batch.column(0)]
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(out, pa.string())], names=[*columns, "fingerprint"])

    rows = docs.select(F.col("text").cast("string").alias("_text"), *columns)
    return rows.mapInArrow(run, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema[1:]) + ", fingerprint string")


def edited_fingerprint(text: str, data: bytes, ends: np.ndarray, follower: str) -> tuple[str, np.ndarray]:
    """The edited text and its sketch; the parse of the part that stayed is taken over."""
    half = len(text) // 2
    edited = text[: len(text) - half] + follower[:half]
    raw = edited.encode()
    stayed = len(text[: len(text) - half].encode())
    kept = int(np.searchsorted(ends, stayed, "right"))
    known = {data[a:b] for a, b in zip([0, *ends[: kept - 1].tolist()] if kept else [], ends[:kept].tolist())}
    at = int(ends[kept - 1]) if kept else 0
    more = np.array(parse(raw, at, known), np.int64)
    end = np.concatenate((ends[:kept], more))
    begin = np.concatenate(([0], end[:-1])) if len(end) else end
    return edited, sketch(raw, begin, end)


_SHAPE = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def _compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come by range, its own ones by descending id, then the next range's first."""
    last = None
    for batch in batches:
        out: list[tuple] = []
        for spot, doc_id, text, own in zip(*(batch.column(i).to_pylist() for i in (0, 1, 2, 3))):
            if last is not None and (last[0] != spot or not last[1]):
                last = None  # another range, or a further row that shares the follower's id
            if last is None and not own:
                continue
            data, ends, mark = _of(text)
            if last is not None:
                out.append(_row(last, text, mark))
            last = (spot, own, doc_id, text, data, ends, mark)
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), _TYPES)], names=_NAMES)


_NAMES = [x.split()[0] for x in _SHAPE.split(", ")]
_TYPES = [{"long": pa.int64(), "string": pa.string(), "double": pa.float64()}[x.split()[1]] for x in _SHAPE.split(", ")]


def _row(last: tuple, follower: str, follower_mark: np.ndarray) -> tuple:
    _, _, doc_id, text, data, ends, mark = last
    edited, edited_mark = edited_fingerprint(text, data, ends, follower)
    return (
        doc_id, len(text), hashlib.sha256(edited.encode()).hexdigest(), to_text(mark), to_text(edited_mark), likeness(mark, edited_mark), likeness(mark, follower_mark),
    )


_KEY = np.dtype([("id", "<i8"), ("h", "<i8")])


def _keys(ids: np.ndarray, h: np.ndarray) -> np.ndarray:
    out = np.empty(len(ids), _KEY)
    out["id"], out["h"] = ids, h
    return out


def _spots(tops: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """The range of each key: the first one whose largest key is not smaller."""
    lo, hi = np.searchsorted(tops["id"], keys["id"], "left"), np.searchsorted(tops["id"], keys["id"], "right")
    several = np.flatnonzero(lo < hi)  # ids that bound a range: the text's hash decides
    for i in np.unique(keys["id"][several]).tolist():
        some = several[keys["id"][several] == i]
        a, b = int(lo[some[0]]), int(hi[some[0]])
        lo[some] = a + np.searchsorted(tops["h"][a:b], keys["h"][some], "left")
    return lo


def _deal(tops: np.ndarray):
    """Rows to ranges; a range's first row also goes to the range above it as the follower there."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys = _keys(*(batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1)))
            spot = _spots(tops, keys)
            yield pa.RecordBatch.from_arrays([pa.array(spot.astype(np.int64)), *batch.columns, pa.array(np.ones(len(keys), bool))], names=["spot", "doc_id", "h", "text", "own"])
            first = np.flatnonzero(tops[spot] == keys)
            if len(first):
                above = np.where(spot[first] + 1 < len(tops), spot[first] + 1, 0)  # after the last comes the first
                some = batch.take(pa.array(first))
                yield pa.RecordBatch.from_arrays([pa.array(above.astype(np.int64)), *some.columns, pa.array(np.zeros(len(first), bool))], names=["spot", "doc_id", "h", "text", "own"])

    return run


def compare_with_edits(docs: DataFrame, ranges: int | None = None) -> DataFrame:
    """Fingerprints of every text and of its edited text, with two likenesses.

    The edited text has its last floor(n_chars / 2) code points replaced by the first as many
    (or all) of the next document, by descending doc_id; after the last comes the first, and a
    lone document follows itself. Documents fall into ranges of (doc_id, text hash) whose bounds
    are those of some rows, so each text is shuffled once and only the first row of a range
    twice, and an id that very many rows share is spread too. Rows that repeat an id come by
    descending hash of their texts; rows without an id come last. A null text counts as empty.
    An empty table gives an empty result.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    hidden = -(1 << 63)  # stands for a null id while sorting
    keyed = rows.select(F.coalesce("doc_id", F.lit(hidden)).alias("doc_id"), F.xxhash64("text").alias("h"), "text")
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    if ranges is None:
        ranges = min(MAX_RANGES, 4 * parts)
    mark = F.pmod(F.xxhash64("doc_id", "h"), F.lit(1 << 40))
    total, top = keyed.agg(F.count(F.lit(1)), F.max(F.struct("doc_id", "h"))).first()
    if not total:
        return spark.createDataFrame([], _SHAPE)
    share = min(1.0, SAMPLED * ranges / total)  # about SAMPLED keys a range reach the driver
    found = keyed.select("doc_id", "h").where(mark < F.lit(int(share * (1 << 40)))).distinct().orderBy("doc_id", "h").toArrow()
    sample = _keys(found.column(0).to_numpy(), found.column(1).to_numpy())
    picked = sample[np.unique(np.linspace(0, len(sample), ranges, endpoint=False).astype(np.int64))[1:] - 1] if len(sample) else sample
    tops = np.unique(np.concatenate((picked, _keys(np.array([top["doc_id"]]), np.array([top["h"]])))))
    dealt = keyed.mapInArrow(K.trimmed(_deal(tops)), "spot long, doc_id long, h long, text string, own boolean")
    ordered = dealt.repartition(parts, "spot").sortWithinPartitions("spot", F.desc("own"), F.desc("doc_id"), F.desc("h"), "text").drop("h")
    return ordered.mapInArrow(K.trimmed(_compare), _SHAPE).withColumn("doc_id", F.nullif("doc_id", F.lit(hidden)))
