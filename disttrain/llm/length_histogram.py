"""Exact histogram of encoded lengths and what its suffix sums answer.

Tasks count their documents by length before anything is shuffled.  Suffix sums run in
two levels, inside blocks of lengths and over blocks, so no window spans all lengths.

Defined cases: null and empty texts have length 0; an empty table gives no rows.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .arrow_text import parts_of, release
from .tokenizing import WordTokenizer


class LengthCounter:
    def __init__(self, tokenizer: WordTokenizer):
        self.tokenizer = tokenizer

    def count(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Lengths and documents of one task, at most a row for each length."""
        seen: Counter = Counter()
        for batch in (part for whole in batches for part in parts_of(whole)):
            seen.update(len(self.tokenizer.ids(t)) // 4 for t in batch.column("text").to_pylist())
        release()
        lengths = sorted(seen)
        yield pa.RecordBatch.from_arrays([pa.array(lengths, pa.int64()), pa.array([seen[x] for x in lengths], pa.int64())], ["length", "documents"])


def length_histogram(docs: DataFrame, tokenizer: WordTokenizer) -> DataFrame:
    """Rows ``length, documents``."""
    parts = docs.select(F.col("text").cast("string").alias("text")).mapInArrow(LengthCounter(tokenizer).count, "length long, documents long")
    return parts.groupBy("length").agg(F.sum("documents").alias("documents"))


def with_suffix_sums(histogram: DataFrame, block: int = 256) -> DataFrame:
    """For each length as a context limit: documents and tokens at or above it, tokens kept when longer documents are cut there, the share of documents at or below it, and the totals."""
    rows = histogram.withColumn("block", F.floor(F.col("length") / block)).withColumn("tokens", F.col("length") * F.col("documents"))
    blocks = rows.groupBy("block").agg(F.sum("documents").alias("d"), F.sum("tokens").alias("t"))
    later = Window.orderBy(F.desc("block")).rowsBetween(Window.unboundedPreceding, -1)
    every = Window.orderBy(F.lit(1)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    blocks = blocks.select("block", *(F.coalesce(F.sum(c).over(later), F.lit(0)).alias(f"{c}_after") for c in "dt"), F.sum("d").over(every).alias("total_documents"), F.sum("t").over(every).alias("total_tokens"))
    here = Window.partitionBy("block").orderBy(F.desc("length")).rowsBetween(Window.unboundedPreceding, 0)
    rows = rows.withColumn("d_here", F.sum("documents").over(here)).withColumn("t_here", F.sum("tokens").over(here)).join(blocks, "block")
    above_d, above_t = F.col("d_here") + F.col("d_after"), F.col("t_here") + F.col("t_after")
    return rows.select(
        "length",
        "documents",
        above_d.alias("documents_at_least"),
        above_t.alias("tokens_at_least"),
        (F.col("total_tokens") - above_t + F.col("length") * above_d).alias("truncated_tokens"),
        ((F.col("total_documents") - above_d + F.col("documents")) / F.col("total_documents")).alias("share_at_most"),
        "total_documents",
        "total_tokens",
    )


def truncated_totals(histogram: DataFrame, limits: list[int]) -> DataFrame:
    """Tokens kept and documents cut for any context limits."""
    spark = histogram.sparkSession
    sums = [F.sum(F.least(F.col("length"), F.lit(x)) * F.col("documents")).alias(f"k{i}") for i, x in enumerate(limits)]
    cuts = [F.sum(F.when(F.col("length") > x, F.col("documents")).otherwise(0)).alias(f"c{i}") for i, x in enumerate(limits)]
    row = histogram.agg(*sums, *cuts).first()
    return spark.createDataFrame([(x, row[f"k{i}"] or 0, row[f"c{i}"] or 0) for i, x in enumerate(limits)], "context_limit long, tokens_kept long, documents_cut long")


def quantile(summed: DataFrame, share: float) -> int | None:
    """The least length that at least ``share`` of the documents do not exceed."""
    return summed.where(F.col("share_at_most") >= share - 1e-12).agg(F.min("length")).first()[0]
