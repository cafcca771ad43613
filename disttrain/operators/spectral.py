"""Spectral hidden Markov model from unigram, bigram and trigram moments: likelihood only, over the most frequent symbols."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.corpus import UNKNOWN


def spectral_hmm(g: DataFrame, rank: int, most: int = 300):
    """Observable operators by a singular value decomposition of the bigram matrix.

    Symbols beyond the ``most`` most frequent are one unknown symbol, so all counts enter and the driver gets a bounded number of them.
    Returns ``(words, start, end, operators, mapped)``, the last the share of occurrences that are unknown.
    """
    top = g.where("n = 1").orderBy(F.desc("cnt"), "gram").limit(most).select("gram")
    words = sorted(r.gram for r in top.collect())
    one = g.where("n = 1").select(F.sum("cnt").alias("every"), F.sum(F.when(~F.col("gram").isin(words), F.col("cnt")).otherwise(0)).alias("other")).first()
    mapped = (one.other or 0) / (one.every or 1)
    if mapped and UNKNOWN not in words:
        words.append(UNKNOWN)
    at, v = {w: i for i, w in enumerate(words)}, len(words)
    named = F.transform(F.split("gram", " "), lambda w: F.when(w.isin(words), w).otherwise(UNKNOWN))
    merged = lambda n: g.where(F.col("n") == n).groupBy(F.array_join(named, " ").alias("gram")).agg(F.sum("cnt").alias("cnt")).collect()
    pairs, triples = merged(2), merged(3)
    p1, p21, p3 = np.zeros(v), np.zeros((v, v)), np.zeros((v, v, v))
    for r in pairs:
        a, b = r.gram.split(" ")
        p21[at[b], at[a]] += r.cnt
        p1[at[a]] += r.cnt
    for r in triples:
        a, b, c = r.gram.split(" ")
        p3[at[b], at[c], at[a]] += r.cnt
    p1, p21, p3 = p1 / p1.sum(), p21 / p21.sum(), p3 / max(p3.sum(), 1)
    u = np.linalg.svd(p21)[0][:, :rank]
    pinv = np.linalg.pinv(u.T @ p21)
    return words, u.T @ p1, np.linalg.pinv(p21.T @ u) @ p1, np.einsum("cr,xca,ak->xrk", u, p3, pinv), mapped


def spectral_prob(model, words: list[str]) -> float:
    """Estimated probability of a window of words; finite samples can make it negative, which callers clip and report."""
    names, b, end, ops, _ = model
    at = {w: i for i, w in enumerate(names)}
    for w in words:
        b = ops[at[w] if w in at else at[UNKNOWN]] @ b
    return float(end @ b)
