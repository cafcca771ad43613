"""Taking rows out of a table by doc_id and a hash of the text, which tells rows of one doc_id apart."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def without(docs: DataFrame, text_hash: Column, gone: DataFrame, repeated: DataFrame) -> DataFrame:
    """``docs`` without the rows ``gone(doc_id, h)`` and with one row of each of ``repeated(doc_id, h)``; same columns."""
    keyed = docs.withColumn("__h", text_hash)
    own = F.col("doc_id").cast("long")

    def match(df: DataFrame) -> tuple[DataFrame, Column]:
        named = df.select(F.col("doc_id").alias("__doc"), F.col("h").alias("__hash"))
        return named, own.eqNullSafe(F.col("__doc")) & (F.col("__h") == F.col("__hash"))

    out = keyed.join(*match(gone), "left_anti")
    if not repeated.isEmpty():
        once = out.join(*match(repeated), "left_semi").dropDuplicates(["doc_id", "__h"])
        out = out.join(*match(repeated), "left_anti").unionByName(once)
    return out.drop("__h")
