"""Backoff language models of the kept n-grams.

Tables: ``states(hist, len)``, ``arcs(hist, word, dest, k)`` with ``dest`` null on the stop
mark (and the whole number ``use`` behind ``k`` where there is one), ``phi(hist, dest, k)`` for backing off to the history without its first word.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.corpus import START, STOP
from ..sources.storage import settle
from .ngrams import history, last, suffix


def _shorter() -> F.Column:
    return F.expr("if(len > 1, substring(hist, instr(hist, ' ') + 1), '')")


@dataclass
class LanguageModel:
    states: DataFrame
    arcs: DataFrame
    phi: DataFrame
    order: int
    visits: DataFrame | None = None


def usage(g: DataFrame) -> DataFrame:
    """``n, gram, use``: positions whose longest kept gram this is, from counts alone."""
    longer = g.where("n >= 3").select((F.col("n") - 1).cast("int").alias("n"), suffix().alias("gram"), F.col("cnt").alias("c"))
    longer = longer.groupBy("n", "gram").agg(F.sum("c").alias("c"))
    return g.where("n >= 2").join(longer, ["n", "gram"], "left").select("n", "gram", (F.col("cnt") - F.coalesce("c", F.lit(0))).alias("use"))


def states(g: DataFrame) -> DataFrame:
    """Histories that some kept gram extends."""
    return g.where("n >= 2").select(history().alias("hist"), (F.col("n") - 1).cast("int").alias("len")).distinct()


def destinations(arcs: DataFrame, held: DataFrame, order: int) -> DataFrame:
    """``arcs(hist, word, len, ...)`` with ``dest``, the longest state that ends history and word."""
    whole = "if(len = 0, word, concat(hist, ' ', word))"
    ends = F.expr(f"transform(sequence(1, least(len + 1, {order - 1})), k -> substring_index({whole}, ' ', -k))")
    moving = arcs.where(F.col("word") != STOP)
    tried = moving.select("hist", "word", F.explode(ends).alias("dest")).join(held.select(F.col("hist").alias("dest"), F.col("len").alias("dest_len")), "dest")
    best = tried.groupBy("hist", "word").agg(F.max_by("dest", "dest_len").alias("dest"))
    return arcs.join(best, ["hist", "word"], "left")


def visits(use: DataFrame, moved: DataFrame, held: DataFrame) -> DataFrame:
    """``hist, len, visits, flow``: how often each state is entered and how often left by backing off, in whole numbers.

    A state passes on what it is given beyond its own use, and backing off only shortens a
    history; so its flow is the sum of this excess over all states that end in its words, and
    one aggregation over the ends of histories settles every length.  ``moved`` has the
    used grams with ``dest``.
    """
    own = use.select(history().alias("hist"), F.col("use").alias("out"), (-F.col("use")).alias("excess"))
    come = moved.where("dest is not null").select(F.col("dest").alias("hist"), F.lit(0).cast("long").alias("out"), F.col("use").alias("excess"))
    # The start state is entered once a sentence; its grams have no longer form, so their use is their count.
    begin = use.where(f"n = 2 and substring_index(gram, ' ', 1) = '{START}'").select(F.lit(START).alias("hist"), F.lit(0).cast("long").alias("out"), F.col("use").alias("excess"))
    rows = own.unionByName(come).unionByName(begin)
    ends = F.expr("transform(sequence(1, size(split(hist, ' '))), k -> struct(substring_index(hist, ' ', -k) as end, k = size(split(hist, ' ')) as whole))")
    rows = rows.select(F.explode(ends).alias("e"), "out", "excess").select(F.col("e.end").alias("hist"), F.when(F.col("e.whole"), F.col("out")).otherwise(0).alias("out"), "excess")
    total = rows.groupBy("hist").agg(F.sum("out").alias("out"), F.sum("excess").alias("flow"))
    return held.join(total, "hist").select("hist", "len", (F.col("flow") + F.col("out")).alias("visits"), "flow")


def estimate_backoff(g: DataFrame, estimator: str = "residual", order: int = 5, discount: float = 0.5) -> LanguageModel:
    """Weights of words and of backing off.

    ``residual`` gives each position to its longest kept gram, so weights are locally
    normalised and forward mass is visits over sentences.  ``leftover`` keeps relative
    frequencies and backs off with what pruning removed.  ``absolute`` and ``witten_bell`` set
    mass aside at every state and end in the unigram state, so every known word can follow.
    """
    held = states(g)
    if estimator == "residual":
        use = settle(usage(g))
        rows = use.where("use > 0").select(history().alias("hist"), last().alias("word"), (F.col("n") - 1).alias("len"), "use")
        moved = settle(destinations(rows, held, order))
        seen = settle(visits(use, moved, held))
        rows = moved.join(seen.select("hist", "visits"), "hist")
        arcs = rows.select("hist", "word", "dest", (F.col("use") / F.col("visits")).alias("k"), "use")
        phi = seen.where("flow > 0").select("hist", _shorter().alias("dest"), (F.col("flow") / F.col("visits")).alias("k"))
        return LanguageModel(held, arcs, phi, order, seen)
    rows = g.where("n >= 2").select(history().alias("hist"), last().alias("word"), (F.col("n") - 1).cast("int").alias("len"), "cnt")
    total = g.where(f"gram <> '{STOP}'").select(F.col("gram").alias("hist"), F.col("cnt").alias("total"))
    if estimator == "leftover":
        rows = rows.join(total, "hist").withColumn("k", F.col("cnt") / F.col("total"))
    else:
        words = g.where(f"n = 1 and gram <> '{START}'").select(F.lit("").alias("hist"), F.col("gram").alias("word"), F.lit(0).alias("len"), "cnt")
        every = words.groupBy("hist").agg(F.sum("cnt").alias("total"))
        kinds = rows.groupBy("hist").agg(F.count("*").alias("kinds"))
        rows = rows.join(total, "hist").join(kinds, "hist")
        k = F.greatest(F.col("cnt") - discount, F.lit(0.0)) / F.col("total") if estimator == "absolute" else F.col("cnt") / (F.col("total") + F.col("kinds"))
        rows = rows.withColumn("k", k).drop("kinds").unionByName(words.join(every, "hist").withColumn("k", F.col("cnt") / F.col("total")))
        held = held.unionByName(words.select("hist", "len").distinct())
    kept = rows.groupBy("hist", "len").agg(F.sum("k").alias("kept"))
    phi = kept.where("len > 0 and 1 - kept > 1e-12").select("hist", _shorter().alias("dest"), (1 - F.col("kept")).alias("k"))
    if estimator == "leftover":
        phi = phi.where("dest <> ''")
    arcs = destinations(rows, held, order).select("hist", "word", "dest", "k")
    return LanguageModel(held, arcs, phi, order)
