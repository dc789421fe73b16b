"""Queries of the operators in this subpackage, over whole tables, and their SQL where it can say them."""

from __future__ import annotations

import math

from neardup import _tokenizer_assets
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from neardup.llm import bpe, context_tree, minhash, mixing, phrases, privacy, quality, shards, topk, toxicity, unigram
from neardup.plans.scratch import Scratch

VOCABULARY = _tokenizer_assets.path("byte_bpe_50k.tiktoken")


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def remainder(column: str, modulus: int) -> Column:
    """crc32 of the id as text, modulo ``modulus``; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")) % modulus


def op1_minhash_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(_table(spark, sf_dir, "documents")).drop("set_key")


def op2_information_sanitisation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return privacy.digest(privacy.find_personal_data(_table(spark, sf_dir, "documents")))


def op3_hypergeometric_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = shards.shuffle_into_shards(shards.measured(_table(spark, sf_dir, "documents")), ["doc_id", "text_crc32", "size"], 40)
    return rows.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op4_phrase_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return phrases.compare_with_edits(_table(spark, sf_dir, "documents"))


def op5_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    encoded = bpe.encode(_table(spark, sf_dir, "documents"), VOCABULARY, _tokenizer_assets.PATTERN)
    return bpe.decode(encoded, VOCABULARY).select("doc_id", "n_tokens", F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def op6_context_tree_weighting(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "language-model")
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text", (remainder("doc_id", 7) == 2).alias("held_out"))
    docs = docs.withColumn("train", ~F.col("held_out"))
    model = context_tree.train(docs.where("train"), scratch=scratch)
    counts = unigram.counted(docs, "train", scratch)
    bits = context_tree.score(docs, model, [], placed=True, chunk_bytes=unigram.CHUNK_BYTES, unknown=counts.unknown, novelty=counts.novelty)
    rows = unigram.unigram_scores(docs, "train", ["doc_id", "held_out"], scratch, placed=True, counts=counts).join(bits.select("chunk", "place", "bits", "token_bits"), ["chunk", "place"])
    log10 = lambda c: F.col(c) * -math.log10(2)
    return rows.select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", log10("token_bits").alias("score"), log10("bits").alias("spelled_score"))


def op7_temperature_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "source", "text")
    return mixing.mix(docs).select("doc_id", "source", "n_tokens", "epoch", "block", "rank")


def _classified(rows: DataFrame, modulus: int, held: int) -> DataFrame:
    return rows.select("doc_id", (remainder("doc_id", modulus) == held).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op8_attention_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    model = quality.learn(docs, _table(spark, sf_dir, "labels").where(remainder("doc_id", 3) != 1))
    return _classified(quality.score(docs, model, ["doc_id"]), 3, 1)


def toxicity_lexicon(spark: SparkSession, docs: DataFrame, sf_dir: str) -> toxicity.Lexicon:
    return toxicity.learn(docs, _table(spark, sf_dir, "labels").where(remainder("doc_id", 5) != 0))


def op9_toxicity_lexicon(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return _classified(toxicity.score(docs, toxicity_lexicon(spark, docs, sf_dir), ["doc_id"]), 5, 0)


def op10_tiled_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = topk.quantised(_table(spark, sf_dir, "embeddings"), "vec_id", "embedding")
    return topk.top_k(vectors, vectors.where("vec_id % 20 = 0"), 20)


QUERIES = {
    f.__name__: f
    for f in (
        op1_minhash_near_duplicates, op2_information_sanitisation, op3_hypergeometric_shards, op4_phrase_fingerprints, op5_byte_bpe, op6_context_tree_weighting,
        op7_temperature_mixing, op8_attention_quality, op9_toxicity_lexicon, op10_tiled_top_k,
    )
}

ORACLES = {
    "op1_minhash_near_duplicates": r"""
with recursive w as (
  select doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as t from documents),
s as (
  select doc_id, case when t is null or len(t) = 0 then [] when len(t) < 5 then [array_to_string(t, ' ')]
    else list_distinct([array_to_string(t[i:i+4], ' ') for i in range(1, len(t) - 3)]) end as sh from w),
n as (select doc_id, len(sh)::bigint as n_shingles from s),
e as (select doc_id, md5(x) as x from (select doc_id, unnest(sh) as x from s)),
p as (select a.doc_id as a, b.doc_id as b, count(*) as common from e a join e b on a.x = b.x and a.doc_id < b.doc_id group by 1, 2),
l as (select a, b from p join n na on na.doc_id = a join n nb on nb.doc_id = b where 100 * common >= 75 * (na.n_shingles + nb.n_shingles - common)),
u as (select a, b from l union select b, a from l),
r(doc_id, spot) as (select doc_id, doc_id from n union select r.doc_id, u.b from r join u on u.a = r.spot),
c as (select doc_id, min(spot) as component_id from r group by 1)
select n.doc_id, n_shingles, component_id, n.doc_id = component_id as kept from n join c using (doc_id)""",
    "op10_tiled_top_k": """
with v as (
  select vec_id, list_transform(embedding, lambda x: floor(64 * x::double)) as v from embeddings
  where embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
s as (
  select q.vec_id as query_id, c.vec_id, list_inner_product(q.v, c.v)::bigint as score from v q join v c on q.vec_id <> c.vec_id where q.vec_id % 20 = 0)
select query_id, (row_number() over (partition by query_id order by score desc, vec_id))::int as rank, vec_id, score from s
qualify row_number() over (partition by query_id order by score desc, vec_id) <= 20""",
}
