"""Token sequences to shingles."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window


def runs(tokens: str, w: int, short: str = "whole", sep: str = " ") -> Column:
    """Array of the length-w runs in order. A shorter document: itself (``whole``) or nothing (``drop``)."""
    n = F.size(tokens)
    long = F.transform(F.sequence(F.lit(1), n - w + 1), lambda i: F.array_join(F.slice(tokens, i, w), sep))
    none = F.array().cast("array<string>")
    if short not in ("whole", "drop"):
        raise ValueError("short is whole or drop")
    return F.when(n >= w, long).when(n == 0, none).otherwise(F.array(F.array_join(tokens, sep)) if short == "whole" else none)


def shingles(df: DataFrame, w: int = 4, short: str = "whole", bag: bool = False, id_col: str = "doc_id", sep: str = " ") -> DataFrame:
    """(id, shingle) rows, distinct in a document; with ``bag``, (id, shingle, occurrence) from 1.

    Needs a ``tokens`` column. Distinct is taken inside the document, before any shuffle.
    """
    every = df.select(id_col, runs("tokens", w, short, sep).alias("_s"))
    if bag:
        rows = every.select(id_col, F.posexplode_outer("_s").alias("pos", "shingle")).where("shingle is not null")
        return rows.select(id_col, "shingle", F.row_number().over(Window.partitionBy(id_col, "shingle").orderBy("pos")).alias("occurrence"))
    return every.select(id_col, F.explode_outer(F.array_distinct("_s")).alias("shingle")).where("shingle is not null")
