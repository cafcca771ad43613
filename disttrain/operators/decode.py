"""Taggers: the memorised tagger of the automaton, and the majority tagger."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.corpus import START


def fast_tag(s: DataFrame, phi: DataFrame, tags: list[str], order: int) -> DataFrame:
    """``seq_id, pos, word, tag``: the best tag of the longest known n-gram that ends at each word.

    ``phi(hist, word, phi)``.  A join and an aggregation, no dynamic program; a word without
    any arc gets null.
    """
    names = F.array(*map(F.lit, tags))
    best = phi.select("hist", "word", F.expr("cast(array_position(phi, array_max(phi)) as int)").alias("b"))
    w = s.select("seq_id", F.concat(F.array(F.lit(START)), "words").alias("w"))
    at = w.select("seq_id", F.posexplode("w").alias("pos", "word"), "w").where("pos > 0")
    ends = F.expr(f"transform(sequence(1, least(pos, {order - 1})), k -> named_struct('hist', array_join(slice(w, pos - k + 1, k), ' '), 'k', k))")
    tried = at.select("seq_id", "pos", "word", F.explode(ends).alias("x")).select("seq_id", "pos", "word", "x.hist", "x.k")
    found = tried.join(best, ["hist", "word"], "left").groupBy("seq_id", "pos", "word").agg(F.max_by("b", F.when(F.col("b").isNotNull(), F.col("k")).otherwise(0)).alias("b"))
    return found.select("seq_id", (F.col("pos") - 1).alias("pos"), "word", F.when(F.col("b").isNotNull(), F.element_at(names, F.col("b"))).alias("tag"))


def majority_tags(tagged: DataFrame) -> DataFrame:
    """``word, tag``: each word's most frequent tag, the smaller on a tie."""
    counts = tagged.groupBy("word", "tag").agg(F.count("*").alias("c"))
    return counts.groupBy("word").agg(F.min(F.struct(-F.col("c"), "tag")).alias("m")).select("word", F.col("m.tag").alias("tag"))


def one_tagging_per_ngram(tagged_grams: DataFrame) -> DataFrame:
    """``gram, tags``: the single most frequent tag sequence of each n-gram, a stronger assumption than one tag an arc."""
    counts = tagged_grams.groupBy("gram", "tags").agg(F.count("*").alias("c"))
    return counts.groupBy("gram").agg(F.min(F.struct(-F.col("c"), "tags")).alias("m")).select("gram", F.col("m.tags").alias("tags"))


def local_classifier(tagged: DataFrame, order: int) -> DataFrame:
    """``hist, word, phi``-like counts ``hist, word, tag, p``: tag given the n-gram that ends at it, from tagged text ``seq_id, words, tags``."""
    w = tagged.select("tags", F.concat(F.array(F.lit(START)), "words").alias("w"))
    at = w.select(F.posexplode("tags").alias("i", "tag"), "w")
    grams = at.select("tag", F.col("w")[F.col("i") + 1].alias("word"), F.explode(F.expr(f"transform(sequence(1, least(i + 1, {order - 1})), k -> array_join(slice(w, i + 2 - k, k), ' '))")).alias("hist"))
    c = grams.groupBy("hist", "word", "tag").agg(F.count("*").alias("c"))
    return c.join(c.groupBy("hist", "word").agg(F.sum("c").alias("t")), ["hist", "word"]).select("hist", "word", "tag", (F.col("c") / F.col("t")).alias("p"))
