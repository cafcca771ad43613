"""A training-corpus pipeline of five stages over ``documents``.

Each stage takes ``(spark, docs, sf_dir)``; its result is written as Parquet and read
again as the next stage's documents.  All but the last return the columns of ``documents``.
Stages that end in Python settle their result themselves, so that their workers and the JVM
beside them hold batches of bounded rows and bytes, whoever writes the result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from disttrain.llm.exact_dedup import drop_copies
from disttrain.llm.near_dedup import NearDedup
from disttrain.llm.packing import Packer
from disttrain.llm.queries import tokenizer_path
from disttrain.llm.source_mixing import SourceMix
from disttrain.llm.storage import settle
from disttrain.llm.tokenizing import WordTokenizer
from disttrain.llm.toxicity import Toxicity


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that are more likely toxic than not go."""
    return settle(Toxicity().keep_clean(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def exact_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of texts that are equal but for white space the smallest doc_id stays."""
    return drop_copies(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of likeness 0.8 or more on five-word shingles one document stays."""
    return NearDedup().drop(docs)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources at weights 5, 2, 1 repeating, one and a half times the words in all, none above twice; a document taken twice is two rows."""
    return SourceMix().mix(docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of token ids in sequences of 4096."""
    return settle(Packer(WordTokenizer(tokenizer_path()), with_ids=True).run(docs))


STAGES = [("toxicity", toxicity), ("exact_dedup", exact_dedup), ("near_dedup", near_dedup), ("mixing", mixing), ("packing", packing)]

#: Trained scores, hash permutations and token ids have no SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = stage(spark, docs, sf_dir)
        docs = docs if hasattr(docs, "settled_at") else settle(docs)
    return STAGES[-1][1](spark, docs, sf_dir)
