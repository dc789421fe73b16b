"""Raw documents to canonical token sequences."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WORD = r"[\p{L}\p{N}]+"

# Markup removal, applied in this order: (pattern, replacement).
MARKUP = (
    (r"(?is)<script.*?</script>", " "),
    (r"(?is)<style.*?</style>", " "),
    (r"(?s)<!--.*?-->", " "),
    (r"<[^>]*>", " "),
    (r"&[A-Za-z0-9#]+;", " "),
)


def spread(df: DataFrame) -> DataFrame:
    """Deals rows over all cores where the input has fewer partitions (one row group is one task)."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if df.rdd.getNumPartitions() < cores else df


def tokens(text: Column, unit: str = "word", fold_case: bool = True, drop_punct: bool = True) -> Column:
    """Array of tokens: words, letters or lines. A null text has none."""
    text = F.coalesce(text, F.lit(""))
    text = F.lower(text) if fold_case else text
    if unit == "word":
        return F.regexp_extract_all(text, F.lit(WORD if drop_punct else r"\S+"), F.lit(0))
    if unit == "letter":
        kept = F.regexp_replace(text, r"[^\p{L}\p{N}]+" if drop_punct else r"\s+", "")
        return F.regexp_extract_all(kept, F.lit("(?s)."), F.lit(0))
    if unit == "line":
        return F.filter(F.transform(F.split(text, "\n"), lambda x: F.trim(x)), lambda x: x != "")
    raise ValueError("unit is word, letter or line")


def canonical_tokens(df: DataFrame, text_col: str = "text", unit: str = "word", fold_case: bool = True, drop_punct: bool = True) -> DataFrame:
    """``df`` with a ``tokens`` column."""
    return df.withColumn("tokens", tokens(F.col(text_col), unit, fold_case, drop_punct))


def strip_markup(df: DataFrame, html_col: str = "html", out: str = "text") -> DataFrame:
    """``df`` with the text of an HTML column: scripts, styles, comments, tags and entities go."""
    text = F.coalesce(F.col(html_col), F.lit(""))
    for pattern, by in MARKUP:
        text = F.regexp_replace(text, pattern, by)
    return df.withColumn(out, F.trim(F.regexp_replace(text, r"[ \t\r\n]+", " ")))


def drop_boilerplate(df: DataFrame, min_share: float = 0.5, min_docs: int = 2) -> DataFrame:
    """(doc_id, text) without lines that stand in at least ``min_share`` of their source's documents."""
    lines = spread(df.select("doc_id", "source", "text")).select("doc_id", "source", F.posexplode_outer(F.split("text", "\n")).alias("pos", "line"))
    docs = df.groupBy("source").agg(F.count(F.lit(1)).alias("docs"))
    common = (
        lines.where("trim(line) <> ''").select("doc_id", "source", "line").distinct().groupBy("source", "line").agg(F.count(F.lit(1)).alias("n"))
        .join(docs, "source").where((F.col("n") >= min_docs) & (F.col("n") >= min_share * F.col("docs"))).select("source", "line")
    )
    kept = lines.join(common, ["source", "line"], "left_anti").groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("pos", "line"))).alias("x"))
    return df.select("doc_id").join(kept, "doc_id", "left").select("doc_id", F.coalesce(F.array_join("x.line", "\n"), F.lit("")).alias("text"))
