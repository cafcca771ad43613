"""Counts of n-grams: ``n int, gram string, cnt long``, words of a gram joined by spaces."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.corpus import START, STOP


def history() -> Column:
    """All but the last word of a gram."""
    return F.expr("substring_index(gram, ' ', n - 1)")


def last() -> Column:
    return F.expr("substring_index(gram, ' ', -1)")


def suffix() -> Column:
    """All but the first word of a gram."""
    return F.expr("substring(gram, instr(gram, ' ') + 1)")


def padded(s: DataFrame) -> DataFrame:
    return s.select(F.concat(F.array(F.lit(START)), "words", F.array(F.lit(STOP))).alias("w"), "mult")


def grams_of(s: DataFrame, low: int, high: int) -> DataFrame:
    """``n, gram, mult``: every gram of orders ``low`` to ``high`` at every place."""
    # One column an order, so that an order's arrays are made once though the next builds on them.
    rows, left = padded(s).withColumn("g1", F.col("w")), lambda n: F.greatest(F.size("w") - (n - 1), F.lit(0))
    for n in range(2, high + 1):
        rows = rows.withColumn(f"g{n}", F.zip_with(F.slice(f"g{n - 1}", 1, left(n)), F.slice("w", n, left(n)), lambda a, b: F.concat(a, F.lit(" "), b)))
    rows = rows.select("mult", F.posexplode(F.array(*(f"g{n}" for n in range(low, high + 1)))).alias("n", "gs"))
    return rows.select((F.col("n") + low).cast("int").alias("n"), F.explode("gs").alias("gram"), "mult")


def count_ngrams(s: DataFrame, max_n: int = 5, min_n: int = 1) -> DataFrame:
    """All n-grams with one start and one stop mark a sentence; map-side partial sums before the one shuffle."""
    return grams_of(s, min_n, max_n).groupBy("n", "gram").agg(F.sum("mult").alias("cnt"))


def prune_by_count(g: DataFrame, cutoff: int, keep_upto: int = 2) -> DataFrame:
    """Grams that occur ``cutoff`` times, and all of the lowest orders."""
    return g.where((F.col("n") <= keep_upto) | (F.col("cnt") >= cutoff))


def restrict_order(g: DataFrame, n: int) -> DataFrame:
    return g.where(F.col("n") <= n)


def count_ngrams_levelwise(s: DataFrame, max_n: int, cutoff: int, keep_upto: int = 2) -> DataFrame:
    """Pruned counts, one order at a time: above ``keep_upto`` a gram is counted only if both its shorter parts were kept.

    Each order's candidates are cut before their shuffle by two semi-joins with the
    order below, so what is shuffled shrinks with the kept set instead of the corpus.
    """
    base = prune_by_count(count_ngrams(s, min(keep_upto, max_n)), cutoff, keep_upto)
    done, below = [base], base.where(F.col("n") == keep_upto).where(F.col("cnt") >= cutoff)
    for n in range(keep_upto + 1, max_n + 1):
        rows = grams_of(s, n, n)
        held = below.select("gram")
        rows = rows.join(held.withColumnRenamed("gram", "a"), history() == F.col("a"), "left_semi").join(held.withColumnRenamed("gram", "b"), suffix() == F.col("b"), "left_semi")
        below = rows.groupBy("n", "gram").agg(F.sum("mult").alias("cnt")).where(F.col("cnt") >= cutoff)
        done.append(below)
    return reduce(DataFrame.unionByName, done)


def from_ngram_table(spark, path: str) -> DataFrame:
    """Counts from storage, with no corpus at hand."""
    return spark.read.parquet(path).select(F.col("n").cast("int").alias("n"), "gram", F.col("cnt").cast("long").alias("cnt"))


def save_ngrams(g: DataFrame, path: str) -> None:
    g.write.mode("overwrite").partitionBy("n").parquet(path)


def merge_ngrams(tables: list[tuple[DataFrame, int]]) -> DataFrame:
    """Weighted sum of count tables, as of several domains."""
    weighted = [g.select("n", "gram", (F.col("cnt") * w).alias("cnt")) for g, w in tables]
    return reduce(DataFrame.unionByName, weighted).groupBy("n", "gram").agg(F.sum("cnt").alias("cnt"))


def close_under_parts(g: DataFrame, every: DataFrame, max_n: int) -> DataFrame:
    """``g`` with the history and suffix of each of its grams, counts from ``every``."""
    held = g.select("n", "gram")
    for n in range(max_n, 1, -1):
        top = held.where(F.col("n") == n)
        less = top.select((F.col("n") - 1).alias("n"), history().alias("gram")).unionByName(top.select((F.col("n") - 1).alias("n"), suffix().alias("gram")))
        held = held.unionByName(less).distinct()
    return every.join(held, ["n", "gram"], "left_semi")


def prune_by_entropy(g: DataFrame, eps: float, keep_upto: int = 2, discount: float = 0.5) -> DataFrame:
    """Relative-entropy pruning: drop a gram when the discounted backoff model without it is close to the model with it.

    A gram's cost is the relative entropy between the two, its history's backoff weight renormalised as
    if it alone were gone: the gram's own loss, and the change for all words the history lacks.
    What stays is closed under parts.
    """
    total = g.where(f"n = 1 and gram <> '{START}'").agg(F.sum("cnt")).first()[0] or 1
    one = g.where(f"n = 1 and gram <> '{START}'").select("gram", (F.col("cnt") / total).alias("p"))
    held = g.where("n >= 1").select(F.col("gram").alias("h"), F.col("cnt").alias("ch"))
    more = g.where("n >= 2").select("n", "gram", "cnt", history().alias("h"), suffix().alias("sfx")).join(held, "h")
    more = more.withColumn("p", (F.col("cnt") - discount) / F.col("ch"))
    # Every suffix is a kept gram, so its weight is read off its own row.
    low = one.unionByName(more.select("gram", "p")).select(F.col("gram").alias("sfx"), F.col("p").alias("q"))
    more = more.join(low, "sfx")
    sums = more.groupBy("h").agg(F.sum("p").alias("sp"), F.sum("q").alias("sq"))
    rows = more.where(F.col("n") > keep_upto).join(sums, "h")
    weight = F.log((1 - F.col("sp")) / (1 - F.col("sq")))
    without = F.log((1 - F.col("sp") + F.col("p")) / (1 - F.col("sq") + F.col("q")))
    loss = -(F.col("ch") / total) * (F.col("p") * (F.log("q") + without - F.log("p")) + (without - weight) * (1 - F.col("sp")))
    kept = rows.where(loss >= eps).select("n", "gram", "cnt").unionByName(g.where(F.col("n") <= keep_upto))
    top = int(g.agg(F.max("n")).first()[0] or 1)
    return close_under_parts(kept, g, top)
