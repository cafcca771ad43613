"""Functions for the SQL surface."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


class _Grams:
    def eval(self, text: str, n: int) -> Iterator[tuple[int, str]]:
        import re

        words = re.findall(r"[^\W_]+", (text or "").lower())
        for i in range(len(words) - n + 1):
            yield i, " ".join(words[i : i + n])


def register(spark: SparkSession) -> None:
    """``ngrams_of(text, n)`` as a table function of SQL: ``place, gram``."""
    spark.udtf.register("ngrams_of", udtf(_Grams, returnType="place int, gram string"))
