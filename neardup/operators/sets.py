"""Documents and other things as sets of fingerprints."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from neardup.functions import canon, fingerprint, shingle


@dataclass(frozen=True)
class SetConfig:
    """How a document becomes a set. ``fp``: hash64 (fast), md5_60 or poly (both equal in other engines)."""

    unit: str = "word"
    w: int = 4
    fold_case: bool = True
    drop_punct: bool = True
    short: str = "whole"
    fp: str = "hash64"

    def __post_init__(self):
        if self.w < 1:
            raise ValueError("w is 1 or more")
        fingerprint.tag(self.fp)


PORTABLE = SetConfig(fp="md5_60")


def shingle_set(docs: DataFrame, cfg: SetConfig = SetConfig(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fp), unique together; documents without tokens have no rows. No shuffle beyond spreading the input."""
    rows = canon.canonical_tokens(canon.spread(docs.select(id_col, text_col)), text_col, cfg.unit, cfg.fold_case, cfg.drop_punct)
    tag = fingerprint.tag(cfg.fp)
    return shingle.shingles(rows, cfg.w, cfg.short, id_col=id_col, sep="" if cfg.unit == "letter" else " ").select(id_col, tag("shingle").alias("fp"))


def _gathered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: list[np.ndarray] = []
    last = None
    for batch in batches:
        ids, fps = batch.column(0).to_numpy(), batch.column(1).to_numpy()
        if not len(ids):
            continue
        cut = np.flatnonzero(np.diff(ids)) + 1
        if last is not None and ids[0] != last:
            yield _arrays([last], held)
            held = []
        begin = np.concatenate([[0], cut])
        if len(cut):
            whole = ids[begin[:-1]]
            yield _arrays(whole, [*held, fps[: cut[-1]]], np.concatenate([cut[:1] + sum(map(len, held)), np.diff(cut)]))
            held = []
        held, last = [*held, fps[begin[-1] :]], ids[-1]
    if last is not None:
        yield _arrays([last], held)


def _arrays(ids, parts: list[np.ndarray], sizes=None) -> pa.RecordBatch:
    flat = np.concatenate(parts)
    ends = np.cumsum([len(flat)] if sizes is None else sizes)
    row = np.repeat(np.arange(len(ends)), np.diff(ends, prepend=0))
    flat = flat[np.lexsort((flat, row))]
    return pa.RecordBatch.from_arrays([pa.array(np.asarray(ids, np.int64)), pa.ListArray.from_arrays(pa.array(np.concatenate([[0], ends]), pa.int32()), pa.array(flat))], names=["id", "fp"])


def shingle_arrays(docs: DataFrame, cfg: SetConfig = SetConfig(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fp): the rows of ``shingle_set`` as one sorted array a document, without a shuffle. Ids are longs, one row each."""
    return shingle_set(docs, cfg, id_col, text_col).mapInArrow(_gathered, f"{id_col} long, fp array<long>")


def is_packed(sets: DataFrame) -> bool:
    """Whether the elements are sorted arrays, one a set (``shingle_arrays``), not a row each."""
    return dict(sets.dtypes)["fp"] == "array<bigint>"


def as_rows(sets: DataFrame) -> DataFrame:
    """One row an element, of either form."""
    return sets.withColumn("fp", F.explode("fp")) if is_packed(sets) else sets


def element_set(df: DataFrame, id_col: str, element_cols: list[str], fp: str = "hash64", out_id: str = "set_id") -> DataFrame:
    """(set_id, fp) of arbitrary elements; rows with a null element are left out."""
    some = df.dropna(subset=[id_col, *element_cols]).select(F.col(id_col).alias(out_id), *element_cols).distinct()
    text = F.concat_ws("|", *[F.col(c).cast("string") for c in element_cols])
    tag = F.xxhash64(*element_cols) if fp == "hash64" else fingerprint.tag(fp)(text)
    return some.select(out_id, tag.alias("fp")).distinct()
