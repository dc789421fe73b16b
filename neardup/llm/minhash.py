"""Near-duplicate documents by tensored MinHash banding, links confirmed on full sets.

A document's set holds the 64-bit hashes of its distinct five-word shingles. Two small
collections of hash keys are computed for each set: ``side`` left keys and ``side`` right
keys, each made of ``KEY_MINIMA`` minima. Every pair (left i, right j) is the key of one table, so
``side`` squared tables cost only 2 * KEY_MINIMA * side minima. Two sets of resemblance s
meet in some table with probability (1 - (1 - s^KEY_MINIMA)^side)^2: with the defaults 0.9995
at 0.75, 0.99998 at 0.8, but 0.006 at 0.25, the level of texts that share a passage.

The tables are never expanded for sets that can't meet another one: a left or right key
held by one set alone is dropped first (one aggregation over 2 * side slim rows a set).

Within a table's bucket the members are compared with a few heads, one after the other, not with
each other. Buckets whose members then all lie in one component are done. What is left is compared
exactly: members outside a key's largest component with all members of other components that
they meet in some table. So no link between different components is lost to a cap, and a
bucket of near copies costs a multiple of its size, not its square.

A pair goes on to its full sets only if their parity marks allow a link: bit b of a set's
mark is the parity of its shingles that fall on b, so two marks differ in no more bits than the
sets have elements that only one of them holds, a number which a link bounds by the two sizes. The test
loses no link.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from neardup.llm import kernels as K
from neardup.llm.rows import carried, unpacked
from neardup.operators.components import star_components
from neardup.plans.scratch import Scratch

SHINGLE_WORDS = 5
SIDE = 22
KEY_MINIMA = 4
LINK_SHARE = 75  # link when 100 * intersection >= LINK_SHARE * union
MARK_WORDS = 16  # 64-bit words of a set's parity mark
FILTER_BITS = 22  # of the fixed bitmap that spares texts without candidates the second pass

_MARKS = [f"w{k}" for k in range(MARK_WORDS)]
_rng = np.random.default_rng(75)
HEAD_ORDERS = [0, *(int(x) for x in _rng.integers(1, 1 << 62, 2))]  # bits flipped in a class's number
_WORD_FACTORS = _rng.integers(1, 1 << 63, 64, dtype=np.uint64) | np.uint64(1)
_XOR = _rng.integers(1, 1 << 63, 1024, dtype=np.uint64)
_MUL = _rng.integers(1, 1 << 63, 1024, dtype=np.uint64) | np.uint64(1)


def shingle_sets(data: np.ndarray, offsets: np.ndarray, width: int = SHINGLE_WORDS) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each document of a chunk, with their offsets.

    A document with fewer words than ``width`` has one shingle, its whole word sequence;
    one without words has none.
    """
    start, end, counts = K.words(data, offsets)
    h = K.span_hash(K.prefix_hash(K.LOWER[data]), start, end)
    first = np.concatenate(([0], np.cumsum(counts)))
    runs = np.where(counts == 0, 0, np.maximum(counts - width + 1, 1))
    at = np.concatenate(([0], np.cumsum(runs)))
    total = int(at[-1])
    begin = np.arange(total) + np.repeat(first[:-1] - at[:-1], runs)
    size = np.repeat(np.minimum(counts, width), runs)
    padded = np.concatenate((h, np.zeros(width, np.uint64)))
    out = size.astype(np.uint64)
    for k in range(width):
        out += np.where(k < size, padded[begin + k], np.uint64(0)) * _WORD_FACTORS[k]
    out = K.mix(out)
    for a, b in zip(at[:-1].tolist(), at[1:].tolist()):
        if b - a > 1:
            out[a:b].sort()
    fresh = np.ones(total, bool)
    fresh[1:] = out[1:] != out[:-1]
    fresh[at[:-1][runs > 0]] = True
    return out[fresh], np.concatenate(([0], np.cumsum(fresh)))[at]


def minima(sets: np.ndarray, at: np.ndarray, count: int) -> np.ndarray:
    """The minimum of each of ``count`` permutations of each (non-empty) set."""
    out = np.empty((len(at) - 1, count), np.uint64)
    for k in range(count):
        out[:, k] = np.minimum.reduceat((sets ^ _XOR[k]) * _MUL[k], at[:-1])
    return out


def set_keys(sets: np.ndarray, at: np.ndarray) -> np.ndarray:
    """A 128-bit fingerprint of each (non-empty) set, as two words."""
    n = np.diff(at).astype(np.uint64)
    one = np.add.reduceat(K.mix(sets ^ _XOR[-1]), at[:-1])
    two = np.bitwise_xor.reduceat(K.mix(sets * _MUL[-2] + _XOR[-3]), at[:-1])
    return np.stack((K.mix(one + n), K.mix(two ^ (n * _MUL[-1]))), axis=1)


def marks(sets: np.ndarray, at: np.ndarray) -> np.ndarray:
    """The parity mark of each (non-empty) set: a row of MARK_WORDS words."""
    spot = K.mix(sets ^ _XOR[-5])
    out = np.zeros((len(at) - 1, MARK_WORDS), np.uint64)
    row = np.repeat(np.arange(len(at) - 1), np.diff(at)) * MARK_WORDS + ((spot >> np.uint64(6)) % np.uint64(MARK_WORDS)).astype(np.int64)
    np.bitwise_xor.at(out.reshape(-1), row, np.uint64(1) << (spot & np.uint64(63)))
    return out


def _binary(words: np.ndarray) -> pa.Array:
    """16-byte values from an array of two words a row."""
    fixed = pa.Array.from_buffers(pa.binary(16), len(words), [None, pa.py_buffer(words.astype("<u8").tobytes())])
    return fixed.cast(pa.binary())


def _signatures(side: int, width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r0, r1, data, offsets in K.chunks(batch.column(1)):
                sets, at = shingle_sets(data, offsets, width)
                n = np.diff(at)
                full = np.flatnonzero(n)
                key = np.zeros((r1 - r0, 2), np.uint64)
                slots = np.zeros((0, 2 * side), np.uint64)
                if len(full):
                    bounds = np.append(at[:-1][full], at[-1])
                    m = minima(sets, bounds, 2 * KEY_MINIMA * side)
                    slots = m[:, ::KEY_MINIMA]
                    for k in range(1, KEY_MINIMA):
                        slots = K.mix(slots * _MUL[-4] + m[:, k::KEY_MINIMA])
                    slots = K.mix(slots ^ _XOR[: 2 * side])  # a value names its key; right keys are odd
                    slots = (slots & ~np.uint64(1)) | (np.arange(2 * side) >= side).astype(np.uint64)
                    key[full] = set_keys(sets, bounds)
                ends = np.concatenate(([0], np.cumsum(np.where(n > 0, 2 * side, 0)))).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(slots.reshape(-1).view(np.int64)))
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(r0, r1 - r0), pa.array(n.astype(np.int64)), _binary(key), lists, *(c.slice(r0, r1 - r0) for c in batch.columns[2:])],
                    names=["doc_id", "n_shingles", "set_key", "slots", "h1", "h2"],
                )

    return run


def signatures(docs: DataFrame, side: int = SIDE, width: int = SHINGLE_WORDS) -> DataFrame:
    """(doc_id, n_shingles, set_key, slots, h1, h2): the left keys, then the right keys, of each set, and the text's hash."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), *_text_hash()).mapInArrow(
        K.trimmed(_signatures(side, width)), "doc_id long, n_shingles long, set_key binary, slots array<long>, h1 long, h2 long"
    )


def _text_hash(names: tuple[str, str] = ("h1", "h2")) -> list[Column]:
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return [F.xxhash64(text).alias(names[0]), F.xxhash64(text, F.lit(17)).alias(names[1])]


def _full_sets(bitmap: bytes, width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wanted = np.unpackbits(np.frombuffer(bitmap, np.uint8)).astype(bool)
        for batch in batches:
            texts = batch.column(0).filter(pa.array(wanted[batch.column(1).to_numpy(zero_copy_only=False)]))
            for r0, r1, data, offsets in K.chunks(texts):
                sets, at = shingle_sets(data, offsets, width)
                full = np.flatnonzero(np.diff(at))
                if len(full):
                    bounds = np.append(at[:-1][full], at[-1])
                    bits = [pa.array(np.ascontiguousarray(c).view(np.int64)) for c in marks(sets, bounds).T]
                    yield pa.RecordBatch.from_arrays(
                        [
                            _binary(set_keys(sets, bounds)), pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(sets.view(np.int64))),
                            pa.StructArray.from_arrays(bits, names=_MARKS),
                        ],
                        names=["set_key", "members", "mark"],
                    )

    return run


def near_duplicates(
    docs: DataFrame, side: int = SIDE, width: int = SHINGLE_WORDS, share: int = LINK_SHARE, scratch: Scratch | None = None
) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept, set_key) for every row of ``docs``.

    Reads ``doc_id`` and ``text``; other columns, whatever their names, are ignored. A null or
    empty text, or one of white space only, has an empty set and is linked with nothing. Equal
    sets (exact copies among them) form one class and are compared as one. ``component_id`` is
    the smallest doc_id of the component (null ids don't count); rows that repeat an id each
    get their own text's component. ``kept`` is null-safe equality of the two ids. An empty
    table gives an empty result.
    """
    scratch = scratch or Scratch(docs.sparkSession, "minhash")
    signed, tops = _tops(docs, side, width, share, scratch)
    smallest = tops.groupBy("label").agg(F.min("first_id").alias("component_id"))
    found = scratch.keep(tops.join(smallest, "label").select("set_key", "component_id"))
    scratch.free(tops)
    rows = signed.select("doc_id", "n_shingles", "set_key")
    joined = rows.where("n_shingles > 0").join(found, "set_key").select("doc_id", "n_shingles", "component_id", "set_key")
    alone = rows.where("n_shingles = 0").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"), "set_key")
    return joined.union(alone).select("doc_id", "n_shingles", "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept"), "set_key")


def _tops(docs: DataFrame, side: int, width: int, share: int, scratch: Scratch) -> tuple[DataFrame, DataFrame]:
    """The signatures of all rows, and (set_key, first_id, label) of all classes of equal sets.

    A class has a number, given once as it is written, that stands for its key from then on.
    """
    signed = scratch.keep(signatures(docs, side, width))
    classes = scratch.keep(
        signed.where("n_shingles > 0")
        .groupBy("set_key")
        .agg(F.min("doc_id").alias("first_id"), F.first("slots").alias("slots"))
        .withColumn("cid", F.monotonically_increasing_id())
    )
    labels = _labels(docs, classes, width, share, scratch)
    named = classes.select("set_key", "first_id", "cid").join(labels, "cid", "left")
    tops = scratch.keep(named.select("set_key", "first_id", F.coalesce("label", "cid").alias("label")))
    scratch.free(classes)
    return signed, tops


def _labels(docs: DataFrame, classes: DataFrame, width: int, share: int, scratch: Scratch) -> DataFrame:
    """(cid, label) of the classes that are linked with another class."""
    keys = scratch.keep(_keys(classes))
    tables = scratch.keep(_tables(keys))
    sets = scratch.keep(_members(docs, classes, tables, width, scratch))
    bounds = sets.select("cid", "n", "mark")
    rows, labels, compared = tables.withColumn("label", F.col("cid")), None, []
    for order in HEAD_ORDERS:
        compared.append(scratch.keep(_head_pairs(rows, order)))
        links = _confirm(_hopeful(compared[-1], bounds, share), sets, share)
        labels = scratch.keep(_merged(labels, links, scratch)) if labels is not None else star_components(links, "lo", "hi", "cid", "label", scratch)
        mixed = scratch.keep(_mixed(rows, labels))
        scratch.free(rows)
        rows = mixed
    scratch.free(tables)
    who = scratch.keep(rows.select("cid", "label").distinct())
    pairs = _cross_pairs(who, keys, bounds, share)
    for some in compared:
        pairs = pairs.join(some, ["lo", "hi"], "left_anti")
    rest = scratch.keep(pairs)
    for table in (keys, rows, who, *compared):
        scratch.free(table)
    return _merged(labels, _confirm(rest, sets, share), scratch)


def _merged(labels: DataFrame, links: DataFrame, scratch: Scratch) -> DataFrame:
    """``labels`` after further links, which are followed between labels only."""
    of = lambda end, name: labels.select(F.col("cid").alias(end), F.col("label").alias(name))
    ends = links.join(of("lo", "a"), "lo", "left").join(of("hi", "b"), "hi", "left")
    ends = scratch.keep(ends.select("lo", "hi", F.coalesce("a", "lo").alias("a"), F.coalesce("b", "hi").alias("b")))
    moved = star_components(ends, "a", "b", "label", "top", scratch)
    every = labels.union(ends.select("lo", "a")).union(ends.select("hi", "b")).distinct()
    return every.join(moved, "label", "left").select("cid", F.coalesce("top", "label").alias("label"))


def _keys(classes: DataFrame) -> DataFrame:
    """(cid, left, right): the ascending keys that a class shares with another one, of classes with some of either kind."""
    slots = classes.select("cid", F.explode_outer("slots").alias("slot"))
    met = slots.select("slot").groupBy("slot").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("slot")
    live = slots.join(met, "slot", "left_semi").groupBy("cid").agg(F.array_sort(F.collect_list("slot")).alias("s"))  # 2 * side entries at most
    sides = live.select("cid", F.filter("s", lambda x: x % 2 == 0).alias("left"), F.filter("s", lambda x: x % 2 != 0).alias("right"))
    return sides.where((F.size("left") > 0) & (F.size("right") > 0))


def _tables(keys: DataFrame) -> DataFrame:
    """(bucket, cid) for the buckets of all tables that hold two sets or more."""
    members = keys.select("cid", "right", F.explode_outer("left").alias("l")).select("cid", "l", F.explode_outer("right").alias("r")).select(F.xxhash64("l", "r").alias("bucket"), "cid")
    busy = members.select("bucket").groupBy("bucket").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("bucket")
    return members.join(busy, "bucket", "left_semi")


def _members(docs: DataFrame, classes: DataFrame, tables: DataFrame, width: int, scratch: Scratch) -> DataFrame:
    """(cid, members, n, mark): the full sets of the classes in ``tables``, their sizes and parity marks.

    A bitmap of fixed size tells the second pass which texts may be wanted, so that the
    others are neither shingled again nor shuffled; the join after it is exact.
    """
    slot = lambda c: F.pmod(F.xxhash64(c), F.lit(1 << FILTER_BITS)).cast("int")
    needed = scratch.keep(classes.select("cid", "set_key", "first_id").join(tables.select("cid").distinct(), "cid", "left_semi"))
    hit = np.zeros(1 << FILTER_BITS, bool)
    hit[needed.select(slot("first_id").alias("slot")).distinct().toArrow().column(0).to_numpy()] = True
    found = docs.select(F.col("text").cast("string").alias("text"), slot(F.col("doc_id").cast("long")).alias("slot")).mapInArrow(
        K.trimmed(_full_sets(np.packbits(hit).tobytes(), width)), f"set_key binary, members array<long>, mark struct<{', '.join(f'{w}: long' for w in _MARKS)}>"
    )
    one = found.groupBy("set_key").agg(F.first("members").alias("members"), F.first("mark").alias("mark"))
    return one.join(needed.select("set_key", "cid"), "set_key").select("cid", "members", F.size("members").cast("long").alias("n"), "mark")


def _head_pairs(rows: DataFrame, flipped: int) -> DataFrame:
    """(lo, hi): each member with its bucket's head, the first by an order of the classes, if their labels differ.

    The order is that of the numbers after flipping fixed bits, so all buckets of a group tend to
    have the same few heads.
    """
    first = F.min(F.struct(F.col("cid").bitwiseXOR(F.lit(flipped)).alias("place"), F.col("cid").alias("head"), F.col("label").alias("its"))).alias("first")
    heads = rows.groupBy("bucket").agg(first).select("bucket", "first.head", "first.its")
    pairs = rows.join(heads, "bucket").where("label <> its")
    return pairs.select(F.least("cid", "head").alias("lo"), F.greatest("cid", "head").alias("hi")).distinct()


def _mixed(rows: DataFrame, labels: DataFrame) -> DataFrame:
    """(bucket, cid, label) for the buckets whose members lie in several components."""
    named = rows.select("bucket", "cid").join(labels, "cid", "left").select("bucket", "cid", F.coalesce("label", "cid").alias("label"))
    mixed = named.groupBy("bucket").agg(F.min("label").alias("a"), F.max("label").alias("z")).where("a <> z").select("bucket")
    return named.join(mixed, "bucket", "left_semi")


def _cross_pairs(who: DataFrame, keys: DataFrame, bounds: DataFrame, share: int) -> DataFrame:
    """All pairs (lo, hi) of different components that meet in a table and may be linked.

    Pairs meet by left key, each led by a member outside the key's largest component. The join
    keeps a pair whose sizes and marks allow a link, in the smallest left key that both have, if
    they have a right key in common too.
    """
    rows = who.join(keys, "cid").join(bounds, "cid").select("cid", "label", "n", "mark", "left", "right", F.explode_outer("left").alias("key"))
    sizes = rows.groupBy("key", "label").agg(F.count(F.lit(1)).alias("c"))
    tops = sizes.groupBy("key").agg(F.max(F.struct("c", "label")).alias("top"), F.count(F.lit(1)).alias("several")).where("several > 1").select("key", F.col("top.label").alias("top"))
    met = rows.join(tops, "key")
    named = lambda n: [F.col(c).alias(f"{c}{n}") for c in ("cid", "label", "n", "mark", "left", "right")]
    few = met.where("label <> top").select("key", *named(1))
    many = met.select("key", (F.col("label") == F.col("top")).alias("led"), *named(2))
    fits = f"label1 <> label2 and (led or cid1 < cid2) and {_bound(share)} and arrays_overlap(right1, right2) and array_min(array_intersect(left1, left2)) = m.key"
    met = few.alias("f").join(many.alias("m"), (F.col("f.key") == F.col("m.key")) & F.expr(fits))
    return met.select(F.least("cid1", "cid2").alias("lo"), F.greatest("cid1", "cid2").alias("hi"))


def _apart(one: str, other: str) -> str:
    """SQL for the number of bits in which two parity marks differ."""
    return " + ".join(f"bit_count({one}.{w} ^ {other}.{w})" for w in _MARKS)


def _hopeful(pairs: DataFrame, bounds: DataFrame, share: int) -> DataFrame:
    """The pairs (lo, hi) whose sizes and marks allow a link."""
    of = lambda end, x: bounds.select(F.col("cid").alias(end), F.col("n").alias(f"n{x}"), F.col("mark").alias(f"mark{x}"))
    return pairs.join(of("lo", 1), "lo").join(of("hi", 2), "hi").where(_bound(share)).select("lo", "hi")


def _bound(share: int) -> str:
    """SQL for the two tests that every link passes."""
    return f"100 * least(n1, n2) >= {share} * greatest(n1, n2) and {100 + share} * ({_apart('mark1', 'mark2')}) <= {100 - share} * (n1 + n2)"


def _confirm(pairs: DataFrame, sets: DataFrame, share: int) -> DataFrame:
    """The pairs (lo, hi) whose full sets have the wanted resemblance."""
    a = sets.select(F.col("cid").alias("lo"), F.col("members").alias("sa"))
    b = sets.select(F.col("cid").alias("hi"), F.col("members").alias("sb"))
    both = F.size(F.array_intersect("sa", "sb")).cast("long")
    return pairs.join(a, "lo").join(b, "hi").where(100 * both >= share * (F.size("sa") + F.size("sb") - both)).select("lo", "hi")


def representatives(docs: DataFrame, side: int = SIDE, width: int = SHINGLE_WORDS, share: int = LINK_SHARE, scratch: Scratch | None = None) -> DataFrame:
    """The rows of ``docs`` that stand for their component, with all columns.

    A component keeps one row: that with its smallest doc_id (null ids come last), and among
    several texts of that id the one with the smallest hash. The choice falls on (doc_id, text),
    so another row of the same id is judged by its own text. Documents without words all stay.
    """
    scratch = scratch or Scratch(docs.sparkSession, "minhash")
    signed, tops = _tops(docs, side, width, share, scratch)
    rows = signed.where("n_shingles > 0").join(tops.select("set_key", "label"), "set_key")
    best = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "h1", "h2")).alias("best")
    chosen = rows.groupBy("label").agg(best).select(F.col("best.doc_id").alias("c_id"), F.col("best.h1").alias("c1"), F.col("best.h2").alias("c2"))
    chosen = scratch.keep(chosen)
    scratch.free(signed), scratch.free(tops)
    worded = F.coalesce(F.col("text").cast("string"), F.lit("")).rlike(r"[^\x20\x09-\x0D]")
    h1, h2 = _text_hash()
    keyed = carried(docs.where(worded), id=F.col("doc_id").cast("long"), t1=h1, t2=h2)
    same = F.col("id").eqNullSafe(F.col("c_id")) & (F.col("t1") == F.col("c1")) & (F.col("t2") == F.col("c2"))
    kept = unpacked(keyed.join(chosen, same, "left_semi").dropDuplicates(["id", "t1", "t2"]), docs.columns)
    return kept.union(docs.where(~worded))
