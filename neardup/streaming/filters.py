"""The feature filter over arriving documents."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.utils import AnalysisException

from neardup.functions import canon, fingerprint, shingle
from neardup.functions.permute import MixPermutations
from neardup.operators import features, sketch
from neardup.operators.sets import SetConfig, shingle_set
from neardup.sources.tables import read_feature_index, write_feature_index


def batch_features(docs: DataFrame, k: int = 6, s: int = 14, seed: int = 7, cfg: SetConfig = SetConfig()) -> DataFrame:
    """(doc_id, features) of a static frame of documents, on the fast path."""
    return features.features(sketch.sketch(shingle_set(docs, cfg), MixPermutations(k * s, seed)), k, s)


def feature_stream(docs: DataFrame, k: int = 6, s: int = 14, seed: int = 7, cfg: SetConfig = SetConfig(), keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, ``keep`` columns, features) of a stream or a frame, row by row: no shuffle, no state.

    The features are those of ``batch_features``. Documents without features have no rows.
    """
    tag = fingerprint.tag(cfg.fp)
    rows = canon.canonical_tokens(docs.select("doc_id", *keep, "text"), "text", cfg.unit, cfg.fold_case, cfg.drop_punct)
    runs = rows.select("doc_id", *keep, shingle.runs("tokens", cfg.w, cfg.short, "" if cfg.unit == "letter" else " ").alias("_s"))
    tagged = F.transform(F.array_distinct("_s"), lambda x: tag(x))
    # One array exploded to itself: keeps the optimiser from computing the tokens again in the filter.
    fps = runs.select("doc_id", *keep, F.explode_outer(F.array(tagged)).alias("_f")).where("size(_f) > 0")
    minima = fps.select("doc_id", *keep, sketch.sketch_array(F.col("_f"), MixPermutations(k * s, seed)).alias("sketch"))
    tags = features.features(minima.select(F.struct("doc_id", *keep).alias("_row"), "sketch"), k, s, id_col="_row")
    return tags.select("_row.*", "features")


def filter_batch(batch: DataFrame, index: DataFrame | None, k: int = 6, r: int = 2, feats: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """(survivors' ids, their feature rows): first within the batch, then against the index.

    A batch document goes if it shares r features with a smaller id of the batch's component or
    with an indexed document. Documents without features survive and aren't indexed. ``feats``
    are the batch's features where the caller has them already.
    """
    feats = batch_features(batch, k) if feats is None else feats
    inside = features.keep_representatives(feats, features.near_duplicate_links(feats, k, r))
    left = inside if index is None else inside.join(features.filter_new(inside, index, r).where("kept").select("doc_id"), "doc_id", "left_semi")
    empty = batch.select("doc_id").join(feats.select("doc_id"), "doc_id", "left_anti")
    return left.select("doc_id").union(empty), features.feature_rows(left)


def index_filter(spark: SparkSession, index_path: str, out_path: str, k: int = 6, r: int = 2) -> Callable[[DataFrame, int], None]:
    """A foreachBatch function: writes a batch's survivors and appends them to the index.

    Both writes replace the batch's own folder, so a batch that is run again leaves the same
    result; earlier batches only are read as the index.
    """

    def run(batch: DataFrame, batch_id: int) -> None:
        batch = batch.persist()
        feats = batch_features(batch, k).persist()
        index = read_feature_index(spark, index_path).where(F.col("batch_id") < batch_id) if batch_id else None
        kept, rows = filter_batch(batch, index, k, r, feats)
        kept.write.mode("overwrite").parquet(f"{out_path}/batch_id={batch_id}")
        write_feature_index(rows, index_path, batch_id)
        feats.unpersist()
        batch.unpersist()

    return run


class _FirstSeen(StatefulProcessor):
    """Keeps one id a key: the smallest of the first chunk of rows that the key was met with."""

    def __init__(self, ttl_ms: int | None):
        self.ttl_ms = ttl_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.first = handle.getValueState("first", "id long", self.ttl_ms)

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        first = self.first.get()[0] if self.first.exists() else None
        for chunk in rows:
            if first is None:
                first = int(chunk["id"].min())
                self.first.update((first,))
            later = chunk["id"][chunk["id"] != first].drop_duplicates()
            if len(later):
                yield pd.DataFrame({"a": first, "b": later.to_numpy()}, dtype="int64")

    def close(self) -> None:
        pass


def first_seen_links(feats: DataFrame, k: int = 6, r: int = 2, ttl_ms: int | None = None) -> DataFrame:
    """(a, b): document b shares r features with a, the first document of that key in the stream.

    State is one id a super-feature key, kept for ``ttl_ms`` (None: for good); rows of a key are
    read in chunks, so a frequent key takes no more memory than a rare one. Documents that arrive
    in the order of their ids give the links of ``near_duplicate_links``. Needs the RocksDB state
    store (``spark.sql.streaming.stateStore.providerClass``).
    """
    keys = features.feature_rows(feats) if r == 1 else features.super_features(feats, k, r)
    tags = F.array("v") if r == 1 else F.col("v")
    keyed = keys.select(F.concat_ws(",", F.col("i").cast("string"), tags.cast("array<string>")).alias("key"), "id")
    return keyed.groupBy("key").transformWithStateInPandas(_FirstSeen(ttl_ms), "a long, b long", "Append", "None" if ttl_ms is None else "ProcessingTime")


def late_rows(spark: SparkSession, time_col: str, delay: str, out_path: str) -> Callable[[DataFrame, int], None]:
    """A foreachBatch function: writes rows behind the watermark to ``late``, the others to ``rows``.

    The watermark of a batch is the latest time of the batches before it less ``delay``; rows
    without a time are late. Each batch replaces its own folders, so it can be run again.
    """

    def run(batch: DataFrame, batch_id: int) -> None:
        batch = batch.persist()
        try:
            mark = spark.read.parquet(f"{out_path}/times").where(F.col("batch_id") < batch_id).agg(F.max("latest") - F.expr(f"interval {delay}")).first()[0]
        except AnalysisException:  # no batch has ended yet
            mark = None
        behind = F.col(time_col).isNull() if mark is None else F.coalesce(F.col(time_col) < F.lit(mark), F.lit(True))
        batch.where(~behind).write.mode("overwrite").parquet(f"{out_path}/rows/batch_id={batch_id}")
        batch.where(behind).write.mode("overwrite").parquet(f"{out_path}/late/batch_id={batch_id}")
        batch.agg(F.max(time_col).alias("latest")).write.mode("overwrite").parquet(f"{out_path}/times/batch_id={batch_id}")
        batch.unpersist()

    return run


def exact_dedup(stream: DataFrame, time_col: str = "arrived", delay: str = "1 hour") -> DataFrame:
    """Exact duplicates dropped with state bounded by a watermark."""
    tagged = stream.withColumn("doc_fp", F.xxhash64(F.lower("text")))
    return tagged.withWatermark(time_col, delay).dropDuplicatesWithinWatermark(["doc_fp"])


def windowed_counts(events: DataFrame, window: str = "1 day", slide: str | None = None, delay: str = "1 hour", time_col: str = "ts", session_gap: str | None = None) -> DataFrame:
    """Counts by tumbling, sliding or session window; late rows behind the watermark are left out of a stream."""
    w = F.session_window(time_col, session_gap) if session_gap else F.window(time_col, window, slide)
    return events.withWatermark(time_col, delay).groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def interval_join(left: DataFrame, right: DataFrame, key: str, minutes: int, left_time: str = "lt", right_time: str = "rt", delay: str = "1 hour") -> DataFrame:
    """Pairs of one key whose times are at most ``minutes`` apart; both sides watermarked, so state is bounded."""
    a, b = left.withWatermark(left_time, delay).alias("a"), right.withWatermark(right_time, delay).alias("b")
    near = (F.col(f"a.{key}") == F.col(f"b.{key}")) & F.expr(f"b.{right_time} between a.{left_time} and a.{left_time} + interval {minutes} minutes")
    return a.join(b, near)
