"""A corpus pipeline of five stages: clean, deduplicate, sanitise, mix, encode.

Each stage takes (spark, docs, sf_dir) and works on all rows its predecessor kept; ``run``
writes each result as Parquet in the shared folder and reads it back for the next stage.
"""

from __future__ import annotations

from neardup import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from neardup.llm import bpe, minhash, mixing, privacy, toxicity
from neardup.llm.queries import VOCABULARY, toxicity_lexicon
from neardup.plans.scratch import Scratch


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity score stays below one half."""
    lexicon = toxicity_lexicon(spark, docs, sf_dir)
    return toxicity.accepted(docs, lexicon)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group: the one with the smallest doc_id."""
    return minhash.representatives(docs)


def remove_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts with personal data and the terms that disclose it replaced."""
    return privacy.sanitise(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The flattest mixture that reads every document and none more than twice."""
    return mixing.mix(docs, "repetition", 2.0).select(*docs.columns)


def encode_texts(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens, ids): token ids as little-endian unsigned 32-bit integers."""
    return bpe.encode(docs, VOCABULARY, _tokenizer_assets.PATTERN)


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("personal_data", remove_personal_data),
    ("mixing", mix_sources),
    ("byte_bpe", encode_texts),
]

ORACLE_SQL = None  # learned scores, hash permutations and token merges are beyond SQL; see tests/llm


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents table."""
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    last = None
    for _, stage in STAGES:
        docs = scratch.keep(stage(spark, docs, sf_dir))
        scratch.free(last)
        last = docs
    return docs.select("doc_id", "n_tokens", F.sha2("ids", 256).alias("ids_sha256"))
