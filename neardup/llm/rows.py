"""The caller's columns in one struct, so that no helper column can clash with their names."""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from neardup.llm.kernels import release


def quoted(name: str) -> Column:
    return F.col("`" + name.replace("`", "``") + "`")


def carried(df: DataFrame, **helpers: Column) -> DataFrame:
    """(row, helpers): ``row`` holds all columns of ``df``."""
    return df.select(F.struct(*[quoted(c) for c in df.columns]).alias("row"), *[c.alias(n) for n, c in helpers.items()])


def unpacked(df: DataFrame, columns: list[str], *more: str) -> DataFrame:
    """The named columns out of ``row``, and further columns of ``df``."""
    return df.select(*[F.col("row")[c].alias(c) for c in columns], *more)


def measure(values) -> Callable[[Column], Column]:
    """A double of each text, from a function of a batch of texts; all other columns stay in the JVM."""

    def run(texts: pa.Array) -> pa.Array:
        out = pa.array(values(texts), pa.float64())
        release()
        return out

    one = F.arrow_udf(run, "double")
    return lambda text: one(text.cast("string"))


def scored(docs: DataFrame, columns: list[str], values, name: str = "score") -> DataFrame:
    """``columns`` with ``name`` (double) of each row's text. A column of that name is replaced."""
    return docs.select(*[quoted(c) for c in columns if c.lower() != name], measure(values)(F.col("text")).alias(name))
