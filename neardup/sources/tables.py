"""Readers and writers around the methods: pruned columns, explicit schemas, feature indexes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

DOCUMENT_SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def read_table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A Parquet table with only the wanted columns."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_documents(spark: SparkSession, path: str, kind: str = "parquet", schema: str = DOCUMENT_SCHEMA) -> DataFrame:
    """Documents from parquet, orc, json (lines), csv (header) or text (a line is a document)."""
    if kind in ("parquet", "orc"):
        return spark.read.schema(schema).format(kind).load(path)
    if kind == "json":
        return spark.read.schema(schema).json(path)
    if kind == "csv":
        return spark.read.schema(schema).csv(path, header=True, multiLine=True, escape='"')
    if kind == "text":
        return spark.read.text(path).select(F.xxhash64("value").alias("doc_id"), F.col("value").alias("text"))
    raise ValueError("kind is parquet, orc, json, csv or text")


def stream_documents(spark: SparkSession, path: str, schema: str = DOCUMENT_SCHEMA, files: int = 1) -> DataFrame:
    """Documents as they arrive as Parquet files in a folder."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def write_feature_index(rows: DataFrame, path: str, batch_id: int = 0) -> None:
    """Appends feature rows (i, v, id) as one batch; writing a batch again replaces it."""
    rows.select("i", "v", "id").write.mode("overwrite").parquet(f"{path}/batch_id={batch_id}")


def read_feature_index(spark: SparkSession, path: str) -> DataFrame:
    """(i, v, id, batch_id) of all batches."""
    return spark.read.option("basePath", path).parquet(f"{path}/batch_id=*")


def write_bucketed(rows: DataFrame, table: str, buckets: int = 64) -> None:
    """A managed table bucketed by key, so that probes don't move the index."""
    rows.select("i", "v", "id").write.mode("overwrite").bucketBy(buckets, "i", "v").sortBy("i", "v").saveAsTable(table)
