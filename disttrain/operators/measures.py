"""Cost and accuracy measures."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .automaton import sentence_logprob
from .compact import Machine
from .hmm import Hmm
from .lm import LanguageModel
from .sentence_em import loglik


def heldout_loglik(s: DataFrame, hmm: Hmm) -> DataFrame:
    """``sentences, words, loglik, per_word`` of held-out text."""
    out = loglik(s, hmm).agg(F.count("*").alias("sentences"), F.sum("words").alias("words"), F.sum("loglik").alias("loglik"))
    return out.withColumn("per_word", F.col("loglik") / F.col("words"))


def tag_accuracy(pred: DataFrame, gold: DataFrame) -> DataFrame:
    """``correct, total, accuracy`` over gold ``seq_id, pos, tag``."""
    both = gold.select("seq_id", "pos", F.col("tag").alias("gold")).join(pred.select("seq_id", "pos", "tag"), ["seq_id", "pos"], "left")
    return both.agg(F.sum(F.when(F.col("tag") == F.col("gold"), 1).otherwise(0)).cast("long").alias("correct"), F.count("*").alias("total")).withColumn("accuracy", F.col("correct") / F.col("total"))


def tagger_agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    return tag_accuracy(a, b)


def compression(s: DataFrame, g: DataFrame) -> DataFrame:
    """``words, ngrams, ratio``."""
    words = s.agg(F.sum(F.size("words") * F.col("mult")).alias("words"))
    return words.crossJoin(g.agg(F.count("*").alias("ngrams"))).withColumn("ratio", F.col("words") / F.col("ngrams"))


def lm_perplexity(lm: LanguageModel, s: DataFrame) -> DataFrame:
    """``words, logprob, unseen, perplexity`` of text under the automaton; stop marks count as words."""
    out = sentence_logprob(lm, s).agg(F.sum("words").alias("words"), F.sum("logprob").alias("logprob"), F.sum("unseen").alias("unseen"))
    return out.withColumn("perplexity", F.exp(-F.col("logprob") / (F.col("words") - F.col("unseen"))))


def window_ambiguity(phi: DataFrame, eps: float = 0.05) -> DataFrame:
    """``entropy, ambiguous``: what the word window leaves open, weighed by forward mass."""
    h = F.expr("-aggregate(phi, 0D, (s, p) -> s + if(p > 0, p * ln(p), 0D))")
    many = F.expr(f"size(filter(phi, p -> p > {eps})) >= 2").cast("double")
    return phi.agg((F.sum(F.col("mass") * h) / F.sum("mass")).alias("entropy"), (F.sum(F.col("mass") * many) / F.sum("mass")).alias("ambiguous"))


def marginal_error(phi: DataFrame) -> DataFrame:
    """How far any arc's tags are from summing to one."""
    return phi.agg(F.max(F.abs(F.expr("aggregate(phi, 0D, (s, p) -> s + p) - 1"))).alias("marginal_error"))


def machine_size(m: Machine, tags: int, n_q: int = 1, n_p: int = 2) -> dict[str, int]:
    """Arcs, states, and parameters of the tagged machine against the machine intersected with the model."""
    arcs = len(m.k)
    return {"states": m.states, "arcs": arcs, "phi": arcs * tags**n_q, "intersected": arcs * tags**n_p}


def variational_gap(exact: float, bound: float) -> float:
    return exact - bound


def spread(log: list[dict], key: str = "seconds") -> float:
    """Median of a log column."""
    return float(np.median([r[key] for r in log]))
