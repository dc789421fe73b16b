"""Byte-level BPE through a global distinct-word shuffle.

1. Pre-tokens are exploded with their positions. To keep that small, documents are read in
   *chunks* (a stretch of one input partition, bounded in bytes and in distinct words): a
   chunk has one row for each of its distinct pre-tokens, and each document is the sequence
   of its pre-tokens' numbers within the chunk.
2. The pre-tokens of all chunks are shuffled by value: a chunk sends its distinct words to the
   parts of the word space, packed into one row a part. Each part encodes each of its distinct
   words once. A word that every document holds comes once a chunk, not once an occurrence.
3. The ids return to their chunks, which are put together again by position.
Decoding looks ids up in the token-byte table, whose size the vocabulary fixes.

Step 1 runs twice, for the words and for the sequences, since keeping one run's output would
write the corpus once more than the shuffle does. It numbers words by first appearance, and
either run sends a digest of the words in that order, so a chunk whose runs saw other rows is
an error, never a wrong result. Only an input that is a plain projection or filter of files is
read twice; any other one is written to the shared folder first.
"""

from __future__ import annotations

import base64
import heapq
import zlib
from collections import defaultdict, deque
from collections.abc import Iterator
from hashlib import blake2b
from itertools import chain, count, islice

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from neardup.llm import kernels as K
from neardup.plans.scratch import Scratch

CHUNK_BYTES = 6 << 20
CHUNK_WORDS = 1 << 18
STRETCH = 1 << 18  # tokens that are packed at once
PIECE = 1 << 16  # tokens whose ids are gathered at once
KNOWN_WORDS = 1 << 17  # encoded words that a task holds; beyond it they are encoded anew
SHORT = 48  # bytes up to which all pairs of a word are looked through

#: White space as Unicode defines it (what \s means to the reference tokenizer).
_WHITE = "\t-\r \x85\xa0  -     　"
_ready: dict = {}


def _splitter(pattern: str):
    key = ("pattern", pattern)
    if key not in _ready:
        import regex

        inner = pattern.replace(r"[^\s", f"[^{_WHITE}").replace(r"\S", f"[^{_WHITE}]").replace(r"\s", f"[{_WHITE}]")
        _ready[key] = regex.compile(inner)
    return _ready[key]


def read_ranks(path: str) -> dict[bytes, int]:
    """The rank file: one base64 token and its id a line."""
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


def varints(v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Little-endian base-128 bytes of non-negative numbers, and where each one ends."""
    v = v.astype(np.int64)
    most = -(-int(v.max(initial=1)).bit_length() // 7)
    n = np.ones(len(v), np.int64)
    for k in range(1, most):
        n += v >= 1 << (7 * k)
    end = np.cumsum(n)
    out = np.zeros(int(end[-1]) if len(end) else 0, np.uint8)
    begin, has = end - n, np.arange(len(v))
    for k in range(most):
        more = n[has] > k + 1
        out[begin[has] + k] = ((v[has] >> (7 * k)) & 127) | (more * 128)
        has = has[more]
    return out, end


def varint(v: np.ndarray) -> np.ndarray:
    return varints(v)[0]


def unvarint(b: np.ndarray) -> np.ndarray:
    """Inverse of ``varint``."""
    if not len(b):
        return np.zeros(0, np.int64)
    end = np.flatnonzero(b < 128)
    begin = np.concatenate(([0], end[:-1] + 1))
    place = np.arange(len(b)) - np.repeat(begin, end - begin + 1)
    return np.add.reduceat((b & 127).astype(np.int64) << (7 * place), begin)


def gather(values: np.ndarray, begin: np.ndarray, size: np.ndarray) -> np.ndarray:
    """values[begin[i] : begin[i] + size[i]] for all i, end to end."""
    end = np.cumsum(size)
    at = np.arange(int(end[-1]) if len(end) else 0) + np.repeat(begin - (end - size), size)
    return values[at]


def _numbered(pattern: str, chunk_bytes: int, chunk_words: int):
    """Shared by both runs of step 1: yields stretches of rows of one chunk.

    A stretch is (chunk, new words, ids, tokens a row, their numbers); the last three are None
    in the run for the words.
    """

    def run(batches: Iterator[pa.RecordBatch], sequences: bool):
        find = _splitter(pattern).findall
        part, cut, read = TaskContext.get().partitionId(), 0, 0
        known: defaultdict = defaultdict(count().__next__)  # numbers words by first appearance
        for batch in batches:
            pa.default_memory_pool().release_unused()  # of the batch before
            start, had, counts, numbers, tokens = 0, len(known), [], [], 0
            for i, text in enumerate(batch.column(1)):
                text = text.as_py() or ""
                found = find(text)
                if sequences:
                    numbers.append(np.fromiter(map(known.__getitem__, found), np.int32, len(found)))
                    counts.append(len(found))
                else:
                    deque(map(known.__getitem__, found), maxlen=0)
                read += len(text)
                tokens += len(found)
                full = read >= chunk_bytes or len(known) >= chunk_words
                if full or tokens >= STRETCH or i + 1 == len(batch):
                    if sequences:
                        yield (part << 32) | cut, list(islice(known, had, None)), batch.column(0).slice(start, i + 1 - start), counts, np.concatenate(numbers)
                    else:
                        yield (part << 32) | cut, list(islice(known, had, None)), None, None, None
                    start, had, counts, numbers, tokens = i + 1, len(known), [], [], 0
                if full:
                    cut, read, had = cut + 1, 0, 0
                    known = defaultdict(count().__next__)

    return run


def _pack(*columns: np.ndarray) -> tuple[int, bytes]:
    """Number columns one after the other, each led by its size in bytes, compressed."""
    parts = [varint(c).tobytes() for c in columns]
    raw = b"".join(len(x).to_bytes(4, "little") + x for x in parts)
    return len(raw), pa.compress(raw, "zstd", asbytes=True)


def _unpack(size: int, packed: bytes) -> list[np.ndarray]:
    raw, out, at = pa.decompress(packed, size, "zstd", asbytes=True), [], 0
    while at < size:
        n = int.from_bytes(raw[at : at + 4], "little")
        out.append(unvarint(np.frombuffer(raw, np.uint8, n, at + 4)))
        at += 4 + n
    return out


def _ordered(digest, words: list[str]) -> None:
    """Adds words, each led by its length, to a digest."""
    digest.update("".join(f"{len(w)}:{w}" for w in words).encode())


def _words(number, parts: int):
    """For each chunk and part of the word space: the chunk's words there, with their numbers, and the digest of all."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def rows(chunk: int, words: list[str]) -> pa.RecordBatch:
            digest = blake2b(digest_size=16)
            _ordered(digest, words)
            raw = [w.encode() for w in words]
            part = np.fromiter(map(zlib.crc32, raw), np.int64, len(raw)) % parts
            order = np.argsort(part, kind="stable")
            out = []
            for some in np.split(order, np.flatnonzero(np.diff(part[order])) + 1):
                text = b"".join(raw[k] for k in some.tolist())
                out.append((int(part[some[0]]), chunk, *_pack(np.diff(some, prepend=0), np.array([len(raw[k]) for k in some.tolist()])), len(text), pa.compress(text, "zstd", asbytes=True)))
            kinds = (pa.int32(), pa.int64(), pa.int32(), pa.binary(), pa.int32(), pa.binary())
            columns = [pa.array(c, t) for c, t in zip(zip(*out), kinds)]
            return pa.RecordBatch.from_arrays([*columns, pa.array([digest.digest()] * len(out), pa.binary())], names=["part", "chunk", "size", "shape", "bytes", "words", "digest"])

        now, have = None, []
        for chunk, fresh, *_ in number(batches, False):
            if chunk != now and have:
                yield rows(now, have)
                have = []
            now = chunk
            have += fresh
        if have:
            yield rows(now, have)

    return run


def _sequences(number):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, digest = None, None
        for stretch, (chunk, fresh, ids, counts, numbers) in enumerate(number(batches, True)):
            if chunk != now:
                now, digest = chunk, blake2b(digest_size=16)
            _ordered(digest, fresh)
            packed = varint(numbers).tobytes()
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([chunk], pa.int64()), pa.array([ids.to_pylist()], pa.list_(pa.int64())), pa.array([counts], pa.list_(pa.int32())), pa.array([len(packed)], pa.int32()),
                    pa.array([pa.compress(packed, "zstd", asbytes=True)], pa.binary()), pa.array([digest.digest()], pa.binary()), pa.array([stretch], pa.int64()),
                ],
                names=["chunk", "doc_ids", "counts", "size", "numbers", "digest", "stretch"],
            )

    return run


def merged(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Ids of one pre-token: the adjacent pair of lowest rank (the first among equals) is joined until none has a rank."""
    if word in ranks:
        return [ranks[word]]
    cut = list(range(len(word) + 1))
    if len(word) <= SHORT:
        pair = [ranks.get(word[i : i + 2]) for i in range(len(word) - 1)]
        while True:
            best = min((r for r in pair if r is not None), default=None)
            if best is None:
                return [ranks[word[a:b]] for a, b in zip(cut[:-1], cut[1:])]
            i = pair.index(best)
            del cut[i + 1], pair[i]
            if i < len(pair):
                pair[i] = ranks.get(word[cut[i] : cut[i + 2]])
            if i:
                pair[i - 1] = ranks.get(word[cut[i - 1] : cut[i + 1]])
    after, before, alive = cut[1:] + [len(word)], [-1, *cut[:-1]], [True] * len(word)
    heap = [(ranks[word[i : i + 2]], i, i + 2) for i in range(len(word) - 1) if word[i : i + 2] in ranks]
    heapq.heapify(heap)

    def offer(a: int) -> None:
        if a >= 0 and after[a] < len(word):
            end = after[after[a]]
            rank = ranks.get(word[a:end])
            if rank is not None:
                heapq.heappush(heap, (rank, a, end))

    while heap:
        _, a, end = heapq.heappop(heap)
        if not alive[a] or after[a] >= len(word) or after[after[a]] != end:
            continue  # one of the two has been joined with another meanwhile
        alive[after[a]] = False
        after[a] = end
        if end < len(word):
            before[end] = a
        offer(a)
        offer(before[a])
    out, a = [], 0
    while a < len(word):
        out.append(ranks[word[a : after[a]]])
        a = after[a]
    return out


def _encode(ranks):
    """Each part of the word space lies in one task, which encodes each of its words once (or again beyond KNOWN_WORDS)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = ranks.value
        known: dict[bytes, tuple] = {}
        for batch in batches:
            for row in (batch.slice(k, 1).to_pylist()[0] for k in range(len(batch))):
                step, length = _unpack(row["size"], row["shape"])
                text = pa.decompress(row["words"], row["bytes"], "zstd", asbytes=True)
                end = np.cumsum(length).tolist()
                ids = []
                for a, b in zip([0, *end[:-1]], end):
                    word = text[a:b]
                    found = known.get(word)
                    if found is None:
                        if len(known) >= KNOWN_WORDS:
                            known.clear()
                        found = known[word] = tuple(merged(word, table))
                    ids.append(found)
                counts = np.fromiter(map(len, ids), np.int64, len(ids))
                size, packed = _pack(step, counts, np.fromiter(chain.from_iterable(ids), np.int64, int(counts.sum())))
                yield pa.RecordBatch.from_arrays([pa.array([row["chunk"]], pa.int64()), pa.array([size], pa.int32()), pa.array([packed], pa.binary())], names=["chunk", "size", "codes"]).append_column("digest", pa.array([row["digest"]], pa.binary()))

    return run


def _lists(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a binary column end to end, and the offsets."""
    array = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    array = pa.concat_arrays(array.chunks) if isinstance(array, pa.ChunkedArray) else array
    _, off, data = array.buffers()
    off = np.frombuffer(off, np.int32)[array.offset : array.offset + len(array) + 1].astype(np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return data[off[0] : off[-1]], off - off[0]


_ENCODED = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids", pa.binary())])


def _assemble(docs: pa.Table, words: pa.Table) -> pa.Table:
    if not docs.num_rows:
        return _ENCODED.empty_table()
    docs = docs.sort_by("stretch")
    seen = set(words.column("digest").to_pylist()) or {blake2b(digest_size=16).digest()}
    if seen != {docs.column("digest")[docs.num_rows - 1].as_py()}:
        raise RuntimeError("the input's rows changed between two readings; write it to files first")
    number, counts, flat = ([np.zeros(0, t)] for t in (np.int64, np.int64, np.uint32))
    for k in range(words.num_rows):
        step, n, ids = _unpack(words.column("size")[k].as_py(), words.column("codes")[k].as_py())
        number.append(np.cumsum(step))
        counts.append(n)
        flat.append(ids.astype("<u4"))
    number, counts, flat = np.concatenate(number), np.concatenate(counts), np.concatenate(flat)
    size = np.full(int(number.max(initial=-1)) + 1, -1, np.int64)
    begin = np.zeros(len(size), np.int64)
    size[number], begin[number] = counts, np.cumsum(counts) - counts
    out = []
    for k in range(docs.num_rows):  # each stretch becomes a batch of its own, written in place
        packed = docs.column("size")[k].as_py()
        seq = unvarint(np.frombuffer(pa.decompress(docs.column("numbers")[k].as_py(), packed, "zstd", asbytes=True), np.uint8)) if packed else np.zeros(0, np.int64)
        tokens = np.asarray(docs.column("counts")[k].values, np.int64)
        upto = np.concatenate(([0], np.cumsum(size[seq])))[np.concatenate(([0], np.cumsum(tokens)))]
        ids, at = np.empty(int(upto[-1]), "<u4"), 0
        for i in range(0, len(seq), PIECE):
            some = gather(flat, begin[seq[i : i + PIECE]], size[seq[i : i + PIECE]])
            ids[at : at + len(some)] = some
            at += len(some)
        if 4 * len(ids) >= 1 << 31:  # one row's offsets would not fit
            raise RuntimeError("a text has more than half a billion tokens")
        column = pa.Array.from_buffers(pa.binary(), len(tokens), [None, pa.py_buffer((4 * upto).astype(np.int32)), pa.py_buffer(ids)])
        out.append(pa.RecordBatch.from_arrays([docs.column("doc_ids")[k].values, pa.array(np.diff(upto)), column], schema=_ENCODED))
    return pa.Table.from_batches(out)


def read_alike(df: DataFrame) -> bool:
    """Whether the plan is a projection or filter of files, whose partitions are the same in every run."""
    nodes, todo = [], [df._jdf.queryExecution().optimizedPlan()]
    while todo:
        node = todo.pop()
        nodes.append(node.nodeName())
        children = node.children()
        todo += [children.apply(i) for i in range(children.size())]
    return all(n in ("Project", "Filter") or n.startswith(("LogicalRelation", "Relation")) for n in nodes)


def encode(
    docs: DataFrame, vocabulary: str, pattern: str, scratch: Scratch | None = None, chunk_bytes: int = CHUNK_BYTES, chunk_words: int = CHUNK_WORDS
) -> DataFrame:
    """(doc_id, n_tokens, ids) for every row; ``ids`` holds little-endian unsigned 32-bit integers.

    ``vocabulary`` is the path of a rank file on the driver. Each match of ``pattern`` is
    encoded by itself, without special tokens. A null or empty text has no tokens; repeated
    rows and ids (null ones too) are encoded row by row; other columns are ignored.
    """
    spark = docs.sparkSession
    scratch = scratch or Scratch(spark, "bpe")
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    if not read_alike(texts):
        texts = scratch.keep(texts)
    ranks = spark.sparkContext.broadcast(read_ranks(vocabulary))  # fixed by the vocabulary
    number = _numbered(pattern, chunk_bytes, chunk_words)
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    words = texts.mapInArrow(K.trimmed(_words(number, parts)), "part int, chunk long, size int, shape binary, bytes int, words binary, digest binary")
    back = words.repartition(parts, "part").mapInArrow(K.trimmed(_encode(ranks)), "chunk long, size int, codes binary, digest binary")
    rows = texts.mapInArrow(K.trimmed(_sequences(number)), "chunk long, doc_ids array<long>, counts array<int>, size int, numbers binary, digest binary, stretch long")
    return rows.groupBy("chunk").cogroup(back.groupBy("chunk")).applyInArrow(K.trimmed_group(_assemble), "doc_id long, n_tokens long, ids binary")


def _decode(ranks):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if "table" not in _ready or _ready["table"][0] != id(ranks.value):
            pieces = [b""] * (max(ranks.value.values()) + 1)
            for token, i in ranks.value.items():
                pieces[i] = token
            size = np.array([len(x) for x in pieces], np.int64)
            _ready["table"] = id(ranks.value), np.frombuffer(b"".join(pieces), np.uint8), np.cumsum(size) - size, size
        _, flat, begin, size = _ready["table"]
        for batch in batches:
            raw, off = _lists(batch.column(batch.num_columns - 1))
            ids, off = raw.view("<u4").astype(np.int64) if len(raw) else np.zeros(0, np.int64), off // 4
            out, row, n = [], 0, len(batch)
            while row < n:
                end = max(row + 1, int(np.searchsorted(off, off[row] + (1 << 18), "right")) - 1)
                some = ids[off[row] : off[end]]
                upto = np.concatenate(([0], np.cumsum(size[some])))[off[row : end + 1] - off[row]].tolist()
                whole = gather(flat, begin[some], size[some]).tobytes()
                out += [whole[a:b] for a, b in zip(upto[:-1], upto[1:])]
                row = end
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(out, pa.binary())], names=[*batch.schema.names, "decoded"])

    return run


def decode(encoded: DataFrame, vocabulary: str) -> DataFrame:
    """Adds ``decoded``, the bytes behind ``ids``; null or empty ids give no bytes."""
    ranks = encoded.sparkSession.sparkContext.broadcast(read_ranks(vocabulary))
    rows = encoded.select(*[c for c in encoded.columns if c not in ("ids", "decoded")], F.coalesce("ids", F.lit(b"")).alias("ids"))
    return rows.mapInArrow(K.trimmed(_decode(ranks)), ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema) + ", decoded binary")
