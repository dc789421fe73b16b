"""Toxicity by a weighted lexicon: folded text, Aho-Corasick, exception phrases, length norm.

Folding lower-cases, replaces homoglyphs (Cyrillic, Greek, full width, accents on disguised
letters stay), digits and signs that stand for letters, drops zero-width characters and turns
punctuation into spaces. Lexicon entries are whole words or word beginnings with a weight;
exception phrases take back the weight of the entries they contain.

The lexicon and the score's calibration are learned from a bounded sample of labelled rows
(``max_toxic``, ``max_clean``), written once: an entry is a word or word beginning much
commoner in toxic rows; of nested beginnings, the longest that keeps the shorter one's
documents is taken. The sample alone bounds the entries.
Fixed entries start the lexicon, so it works without labels too.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from neardup.llm import rows
from neardup.plans.scratch import Scratch

MAX_TOXIC = 4000
MAX_CLEAN = 12000
SHORTEST, LONGEST = 4, 9
PARTIAL_COUNTS = 200_000
LEAST_DOCS, LEAST_WEIGHT = 4, 3.0

# Seed words with their weight, and phrases in which they are harmless.
SEEDS = {"idiot": 4.0, "idiots": 4.0, "moron": 4.0, "morons": 4.0, "stupid": 3.0, "loser": 3.0, "losers": 3.0, "scum": 4.0, "trash": 3.0, "worthless": 3.0, "pathetic": 3.0, "disgusting": 3.0}
EXCEPTIONS = ("trash can", "trash bin", "trash bag", "pond scum", "soap scum", "clown fish", "idiot proof", "worthless check", "stupid question")

# Characters that look like a Latin letter, and what they stand for.
LOOKALIKES = dict(zip("авекмнорстухіјѕԁɡһӏԛԝαοερτυνκι", "abekmhopctyxijsdghlqwaoeptuvki"))
DIGITS = dict(zip("01345789", "oieastbg"))
ZERO_WIDTH = "​‌‍⁠﻿­"


def _table() -> dict[int, str]:
    t: dict[int, str] = {}
    for c in range(128):
        if not chr(c).isalnum():
            t[c] = " "
    t.update({ord(a): b for a, b in {**LOOKALIKES, **DIGITS}.items()})
    t.update({ord(c): "" for c in ZERO_WIDTH})
    t.update({c: " " for c in [*range(0x2010, 0x2030), *range(0x2030, 0x205F), *range(0x3000, 0x3004), 0xA0, 0xA1, 0xAB, 0xB7, 0xBB, 0xBF]})
    t.update({0xFF01 + i: chr(0x21 + i).lower() if chr(0x21 + i).isalnum() else " " for i in range(94)})
    t[ord("@")], t[ord("$")] = "a", "s"
    return t


_FOLD = _table()
_PLAIN = {**_FOLD, ord("@"): " ", ord("$"): " "}


def fold(text: str) -> str:
    """Words of the folded text, each with a space on either side (spaces may repeat)."""
    text = text.lower()
    if "@" in text or "$" in text:  # they stand for a letter only inside a word
        import re

        text = re.sub(r"[@$]+(?!\w)", " ", text).translate(_FOLD)
    else:
        text = text.translate(_PLAIN)
    return f" {text} "


@dataclass
class Lexicon:
    """Weighted entries (" word " or " beginning") with the calibration of the score."""

    entries: dict[str, float]
    exceptions: tuple[str, ...] = EXCEPTIONS
    weights: list[float] = field(default_factory=lambda: [-3.0, 1.5, 0.5])
    _automaton: object = None

    def __getstate__(self):
        return {**self.__dict__, "_automaton": None}

    def automaton(self):
        if self._automaton is None:
            import ahocorasick

            a = ahocorasick.Automaton()
            for e, w in self.entries.items():
                a.add_word(e, w)
            for phrase in self.exceptions:
                whole = fold(phrase)
                back = sum(w for e, w in self.entries.items() if e in whole)
                if back:
                    a.add_word(whole, a.get(whole, 0.0) - back)
            a.make_automaton()
            self._automaton = a
        return self._automaton

    def features(self, text: str) -> tuple[float, float, float]:
        """1, log of the matched weight, matched weight by the square root of the length."""
        folded = fold(text)
        total = max(0.0, sum(w for _, w in self.automaton().iter(folded))) if self.entries else 0.0
        return 1.0, math.log1p(total), total / math.sqrt(10.0 + len(folded) / 6.0)

    def score(self, text: str) -> float:
        z = sum(a * b for a, b in zip(self.weights, self.features(text)))
        return 1.0 / (1.0 + math.exp(-max(-30.0, min(30.0, z))))


def _candidates(text: str) -> set[str]:
    out = set()
    for w in set(fold(text).split()):
        if len(w) >= SHORTEST - 1:
            out.add(f" {w} ")
            out.update(f" {w[:k]}" for k in range(SHORTEST, min(len(w), LONGEST) + 1))
    return out


def _count(batches: Iterator[pa.RecordBatch], wanted: frozenset | None = None) -> Iterator[pa.RecordBatch]:
    """Documents that hold each candidate; partial counts leave whenever many have gathered."""
    seen: Counter = Counter()

    def out() -> pa.RecordBatch:
        return pa.RecordBatch.from_pydict({"entry": pa.array(list(seen), pa.string()), "n": pa.array(list(seen.values()), pa.int64())})

    for batch in batches:
        for text in batch.column(0):
            found = _candidates(text.as_py() or "")
            seen.update(found if wanted is None else found & wanted)
            if len(seen) > PARTIAL_COUNTS:
                yield out()
                seen.clear()
    yield out()


def bounded_sample(rows: DataFrame, label: str, value: int, most: int) -> DataFrame:
    """Ids of at most ``most`` labelled rows of one class, the first by a hash of the id."""
    return rows.where(F.col(label) == value).select("doc_id").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)


def learn(docs: DataFrame, labels: DataFrame, max_toxic: int = MAX_TOXIC, max_clean: int = MAX_CLEAN, scratch: Scratch | None = None) -> Lexicon:
    """Learns a lexicon from rows of ``labels`` (doc_id, toxic) joined with ``docs``.

    Rows without a text or a label teach nothing. Without toxic or clean rows the fixed
    entries and calibration stay.
    """
    scratch = scratch or Scratch(docs.sparkSession, "toxicity")
    texts = docs.select("doc_id", F.col("text").cast("string").alias("text")).where("text is not null")
    picked = [bounded_sample(labels, "toxic", value, most).withColumn("y", F.lit(float(value))) for value, most in ((1, max_toxic), (0, max_clean))]
    sample = scratch.keep(texts.join(F.broadcast(picked[0].union(picked[1])), "doc_id"))  # max_toxic + max_clean ids
    toxic, clean = sample.where("y = 1"), sample.where("y = 0")
    fit = F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(10)) < 7
    shape = "entry string, n long"
    n_toxic, n_clean = toxic.where(fit).count(), clean.where(fit).count()
    lexicon = Lexicon({f" {w} ": x for w, x in SEEDS.items()})
    if not n_toxic or not n_clean:
        scratch.free(sample)
        return lexicon
    least = max(LEAST_DOCS, n_toxic // 500)
    common = toxic.where(fit).select("text").mapInArrow(_count, shape).groupBy("entry").agg(F.sum("n").alias("n")).where(F.col("n") >= least)
    t = {r["entry"]: r["n"] for r in common.collect()}  # in ``least`` of at most max_toxic texts
    wanted = frozenset(t)
    c = {
        r["entry"]: r["n"]
        for r in clean.where(fit).select("text").mapInArrow(lambda it: _count(it, wanted), shape).groupBy("entry").agg(F.sum("n").alias("n")).collect()
    }
    lexicon.entries.update(choose(t, c, n_toxic, n_clean))
    rest = sample.where(~fit).select("y", "text")

    def measure(batches):
        for b in batches:
            x = np.array([lexicon.features(s.as_py() or "") for s in b.column(1)]).reshape(-1, 3)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(x[:, 1]), pa.array(x[:, 2])], names=["y", "a", "b"])

    got = rest.mapInArrow(measure, "y double, a double, b double").toArrow()
    scratch.free(sample)
    y = got.column("y").to_numpy()
    if 0 < y.sum() < len(y):
        x = np.stack([np.ones(len(y)), got.column("a").to_numpy(), got.column("b").to_numpy()], axis=1)
        lexicon.weights = _logistic(x, y).tolist()
    return lexicon


def choose(toxic: dict[str, int], clean: dict[str, int], n_toxic: int, n_clean: int) -> dict[str, float]:
    """Entries much commoner in toxic documents; each stands for its nested ones."""
    weight = {e: math.log((n + 0.5) / (n_toxic + 1)) - math.log((clean.get(e, 0) + 0.5) / (n_clean + 1)) for e, n in toxic.items()}
    strong = {e for e in toxic if weight[e] >= LEAST_WEIGHT}
    longer: dict[str, int] = {}
    for e in strong:  # the commonest entry one step longer
        shorter = e[:-1]
        longer[shorter] = max(longer.get(shorter, 0), toxic[e])
    best = sorted((e for e in strong if e.endswith(" ") or longer.get(e, 0) < 0.95 * toxic[e]), key=lambda e: (len(e), e))
    kept: dict[str, float] = {}
    for e in best:
        if not any(e[:k] in kept and kept[e[:k]] >= weight[e] - 1.5 for k in range(SHORTEST + 1, len(e))):
            kept[e] = min(weight[e], 6.0)
    return dict(sorted(kept.items()))


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2) -> np.ndarray:
    w = np.zeros(x.shape[1])
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(w)), x.T @ (p - y) + ridge * w)
        size = np.abs(step).max()
        w -= step * min(1.0, 3.0 / max(size, 1e-12))
        if size < 1e-8:
            break
    return w


def _values(lexicon: Lexicon):
    return lambda texts: [lexicon.score(t.as_py() or "") for t in texts]


def score(docs: DataFrame, lexicon: Lexicon, columns: list[str]) -> DataFrame:
    """``columns`` of every row with ``score`` (0 to 1); a null or empty text has the score of no match.

    A column named ``score`` is replaced; any other name is free.
    """
    return rows.scored(docs, columns, _values(lexicon))


def accepted(docs: DataFrame, lexicon: Lexicon, limit: float = 0.5) -> DataFrame:
    """The rows of ``docs`` that score less than ``limit``, with all their columns, whatever their names."""
    return docs.where(rows.measure(_values(lexicon))(F.col("text")) < limit)
