"""Quality by attention-based multiple-instance learning.

A document is a bag of passages of ``PASSAGE_WORDS`` words. Each passage has a vector of byte
shares and word statistics; a dense layer encodes it, a gated attention (a tanh branch times a
sigmoid branch) weighs the passages of the document, and a logistic unit scores the weighted
representation. Only document labels are used.

The model is fitted on the driver from a bounded sample of labelled rows (``MAX_DOCS``, of each
``MAX_PASSAGES`` evenly spaced passages at most);
every document is scored whole, passage by passage, from a vectorised pass over its bytes.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from neardup.llm import kernels as K
from neardup.llm import rows

MAX_DOCS = 5000  # labelled documents that are learned from
MAX_PASSAGES = 64  # of a labelled document that are learned from, evenly spaced
PASSAGE_WORDS = 64
HIDDEN = 24

_BIN = np.full(256, 95, np.int64)  # byte classes: printable ASCII, then control, lead and follow-up bytes
_BIN[32:127] = np.arange(95)
_BIN[128:192], _BIN[192:256] = 96, 97
_UPPER, _ALNUM = np.zeros(256, bool), np.zeros(256, bool)
_UPPER[65:91] = True
_ALNUM[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True
WIDTH = 98 + 10


def _distinct(group: np.ndarray, h: np.ndarray, groups: int) -> np.ndarray:
    """Distinct values of h in each group."""
    key = (group.astype(np.uint64) << np.uint64(40)) | (h >> np.uint64(24))
    key.sort()
    fresh = np.ones(len(key), bool)
    fresh[1:] = key[1:] != key[:-1]
    return np.bincount((key[fresh] >> np.uint64(40)).astype(np.int64), minlength=groups).astype(np.float64)


def passages(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The vector of each passage of a chunk, and how many each document has (one at least)."""
    start, end, counts = K.words(data, offsets)
    n_docs = len(counts)
    per = np.maximum(1, -(-counts // PASSAGE_WORDS))
    first = np.concatenate(([0], np.cumsum(counts)))
    base = np.concatenate(([0], np.cumsum(per)))
    total = int(base[-1])
    doc_of_word = np.repeat(np.arange(n_docs), counts)
    group = base[doc_of_word] + (np.arange(len(start)) - first[doc_of_word]) // PASSAGE_WORDS
    words = np.bincount(group, minlength=total).astype(np.float64)
    doc_of = np.repeat(np.arange(n_docs), per)

    # a passage's bytes run from its first word to the next passage's (or the document's end)
    begin = np.empty(total, np.int64)
    begin[:] = offsets[:-1][doc_of]
    lead = np.flatnonzero(np.diff(group, prepend=-1) != 0)
    inner = group[lead] != base[doc_of_word[lead]]
    begin[group[lead[inner]]] = start[lead[inner]]
    stop = np.append(begin[1:], len(data))
    byte_group = np.repeat(np.arange(total), stop - begin)
    shares = np.bincount(byte_group * 98 + _BIN[data], minlength=total * 98).reshape(total, 98).astype(np.float64)
    size = np.maximum(1.0, (stop - begin).astype(np.float64))
    shares /= size[:, None]

    h = K.span_hash(K.prefix_hash(data), start, end)
    some = np.maximum(words, 1.0)
    length = (end - start).astype(np.float64)
    mean = np.bincount(group, length, minlength=total) / some
    spread = np.sqrt(np.maximum(0.0, np.bincount(group, length**2, minlength=total) / some - mean**2))
    distinct = _distinct(group, h, total) / some
    same = np.zeros(len(h))
    same[1:] = (h[1:] == h[:-1]) & (group[1:] == group[:-1])
    odd_end = ~_ALNUM[data[end - 1]] if len(end) else np.zeros(0, bool)
    caps = _UPPER[data[start]] if len(start) else np.zeros(0, bool)
    whole = _distinct(doc_of_word, h, n_docs) / np.maximum(counts, 1)
    more = np.stack(
        (
            np.log1p(words), mean / 10, spread / 10, distinct, np.bincount(group, same, minlength=total) / some, np.bincount(group, odd_end, minlength=total) / some,
            np.bincount(group, caps, minlength=total) / some, whole[doc_of], np.log1p(counts)[doc_of] / 10, (counts == 0)[doc_of].astype(np.float64),
        ),
        axis=1,
    )
    return np.concatenate((shares, more), axis=1).astype(np.float32), per


@dataclass
class GatedAttention:
    """The fitted model; ``score`` takes passages bag by bag."""

    shift: np.ndarray
    scale: np.ndarray
    params: dict[str, np.ndarray]

    def score(self, x: np.ndarray, per: np.ndarray) -> np.ndarray:
        if not len(per):
            return np.zeros(0)
        logit = _forward(self.params, np.clip((x - self.shift) * self.scale, -6, 6), per)[0]
        return 1 / (1 + np.exp(-np.clip(logit, -30, 30)))


def _forward(p: dict, x: np.ndarray, per: np.ndarray):
    at = np.concatenate(([0], np.cumsum(per)))[:-1]
    h = np.tanh(x @ p["W"] + p["b"])
    v, u = np.tanh(h @ p["V"]), 1 / (1 + np.exp(-(h @ p["U"])))
    e = (v * u) @ p["w"]
    e = np.exp(e - np.repeat(np.maximum.reduceat(e, at), per))
    a = e / np.repeat(np.add.reduceat(e, at), per)
    z = np.add.reduceat(h * a[:, None], at, axis=0)
    return z @ p["c"] + p["d"], h, v, u, a, z, at


def _gradients(p: dict, x: np.ndarray, per: np.ndarray, y: np.ndarray, weight: np.ndarray) -> dict:
    logit, h, v, u, a, z, at = _forward(p, x, per)
    g = weight * (1 / (1 + np.exp(-np.clip(logit, -30, 30))) - y) / len(y)
    gz = np.repeat(g[:, None] * p["c"], per, axis=0)
    ga = (gz * h).sum(1)
    ge = a * (ga - np.repeat(np.add.reduceat(a * ga, at), per))
    gv, gu = ge[:, None] * p["w"] * u * (1 - v * v), ge[:, None] * p["w"] * v * u * (1 - u)
    gh = gz * a[:, None] + gv @ p["V"].T + gu @ p["U"].T
    gx = gh * (1 - h * h)
    return {"W": x.T @ gx, "b": gx.sum(0), "V": h.T @ gv, "U": h.T @ gu, "w": ((v * u) * ge[:, None]).sum(0), "c": z.T @ g, "d": np.array(g.sum())}


def fit(x: np.ndarray, per: np.ndarray, y: np.ndarray, epochs: int = 30, batch: int = 64, rate: float = 4e-3, decay: float = 1e-4, seed: int = 3) -> GatedAttention:
    """Adam on the log loss; the rarer class counts up to four times as much."""
    rng = np.random.default_rng(seed)
    shift, scale = x.mean(0), 1 / (x.std(0) + 1e-3)
    x = np.clip((x - shift) * scale, -6, 6).astype(np.float32)
    d, k = x.shape[1], HIDDEN
    p = {"W": rng.normal(0, d**-0.5, (d, k)), "b": np.zeros(k), "V": rng.normal(0, k**-0.5, (k, k)), "U": rng.normal(0, k**-0.5, (k, k)), "w": rng.normal(0, k**-0.5, k), "c": rng.normal(0, k**-0.5, k), "d": np.array(0.0)}
    p = {n: v.astype(np.float32) for n, v in p.items()}
    m, s = {n: np.zeros_like(v) for n, v in p.items()}, {n: np.zeros_like(v) for n, v in p.items()}
    at = np.concatenate(([0], np.cumsum(per)))
    ones = y.mean()
    weight = np.where(y > 0, min(4.0, max(1.0, (1 - ones) / max(ones, 1e-6))), min(4.0, max(1.0, ones / max(1 - ones, 1e-6)))).astype(np.float32)
    t, order = 0, np.arange(len(y))
    for epoch in range(epochs):
        rng.shuffle(order)
        for b in range(0, len(order), batch):
            some = order[b : b + batch]
            rows = np.concatenate([np.arange(at[i], at[i + 1]) for i in some])
            g = _gradients(p, x[rows], per[some], y[some], weight[some])
            t += 1
            now = rate * (1 - epoch / epochs)
            for n in p:
                grad = g[n] + decay * p[n]
                m[n] = 0.9 * m[n] + 0.1 * grad
                s[n] = 0.999 * s[n] + 0.001 * grad * grad
                p[n] = (p[n] - now * (m[n] / (1 - 0.9**t)) / (np.sqrt(s[n] / (1 - 0.999**t)) + 1e-8)).astype(np.float32)
    return GatedAttention(shift, scale, p)


def _vectors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for r0, r1, data, offsets in K.chunks(batch.column(0)):
            x, per = passages(data, offsets)
            first = np.cumsum(per) - per
            some = [a + (np.arange(min(n, MAX_PASSAGES)) * n) // min(n, MAX_PASSAGES) for a, n in zip(first.tolist(), per.tolist())]
            x, per = x[np.concatenate(some)], np.minimum(per, MAX_PASSAGES)
            cut = np.cumsum(per)[:-1]
            yield pa.RecordBatch.from_arrays(
                [batch.column(1).slice(r0, r1 - r0), pa.array(per.astype(np.int32)), pa.array([part.tobytes() for part in np.split(x, cut)], pa.binary())], names=["y", "n", "x"]
            )


def learn(docs: DataFrame, labels: DataFrame, max_docs: int = MAX_DOCS) -> GatedAttention:
    """Fits on at most ``max_docs`` rows of ``labels`` (doc_id, quality), the first by a hash of the id.

    Rows without a text or a label teach nothing; with no row of one class the score is that
    of the other class.
    """
    chosen = labels.where("quality in (0, 1)").groupBy("doc_id").agg(F.max("quality").alias("quality")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_docs)
    known = docs.select("doc_id", F.col("text").cast("string").alias("text")).where("text is not null").join(F.broadcast(chosen), "doc_id")
    got = known.orderBy(F.xxhash64("doc_id"), "doc_id").select("text", F.col("quality").cast("float").alias("y")).mapInArrow(_vectors, "y float, n int, x binary").toArrow()
    y, per = got.column("y").to_numpy(), got.column("n").to_numpy().astype(np.int64)
    if not len(y) or y.min() == y.max():
        zero = {n: np.zeros(s, np.float32) for n, s in {"W": (WIDTH, 1), "b": 1, "V": (1, 1), "U": (1, 1), "w": 1, "c": 1}.items()}
        return GatedAttention(np.zeros(WIDTH), np.ones(WIDTH), {**zero, "d": np.array(0.0 if not len(y) else (4.0 if y[0] else -4.0))})
    x = np.frombuffer(b"".join(got.column("x").to_pylist()), np.float32).reshape(-1, WIDTH)
    return fit(x, per, y)


def score(docs: DataFrame, model: GatedAttention, columns: list[str]) -> DataFrame:
    """``columns`` of every row with ``score`` (0 to 1); a null or empty text is a bag of one empty passage.

    A column named ``score`` is replaced; any other name is free.
    """

    def values(texts: pa.Array) -> np.ndarray:
        found = [model.score(*passages(data, offsets)) for _, _, data, offsets in K.chunks(texts)]
        return np.concatenate(found) if found else np.zeros(0)

    return rows.scored(docs, columns, values)
