"""Hidden Markov models, tag dictionaries and their starts."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass
class Hmm:
    """``trans`` (T+1) x (T+1): row T begins, column T ends; ``emis`` T x V; ``allowed`` T x V."""

    words: list[str]
    tags: list[str]
    trans: np.ndarray
    emis: np.ndarray
    allowed: np.ndarray

    @property
    def index(self) -> dict[str, int]:
        return {w: i for i, w in enumerate(self.words)}


def tag_dictionary(tagged: DataFrame, min_count: int = 5) -> DataFrame:
    """``word, tags, cnt``: the tags seen with a word, for words seen ``min_count`` times; others may take any tag."""
    each = tagged.groupBy("word").agg(F.array_sort(F.collect_set("tag")).alias("tags"), F.count("*").alias("cnt"))
    return each.where(F.col("cnt") >= min_count)


def collapse_tags(tagged: DataFrame, mapping: dict[str, str]) -> DataFrame:
    """Fine tags to coarse ones."""
    table = tagged.sparkSession.createDataFrame(list(mapping.items()), "tag string, coarse string")
    return tagged.join(F.broadcast(table), "tag", "left").withColumn("tag", F.coalesce("coarse", "tag")).drop("coarse")


def init_hmm(words: list[str], tags: list[str], dictionary: dict[str, list[str]] | None = None, how: str = "uniform", seed: int = 0, jitter: float = 0.1, counts=None, smooth: float = 0.1) -> Hmm:
    """A start: ``uniform`` over what the dictionary permits plus seeded jitter, ``random``, or ``supervised`` from counts of tagged text.

    Uniform transitions are a point of symmetry; the jitter breaks it.
    """
    t, v = len(tags), len(words)
    place = {k: i for i, k in enumerate(tags)}
    allowed = np.ones((t, v), bool)
    for j, w in enumerate(words):
        if dictionary and w in dictionary:
            allowed[:, j] = False
            allowed[[place[k] for k in dictionary[w]], j] = True
    rng = np.random.default_rng(seed)
    if how == "supervised":
        trans, emis = counts[0] + smooth, (counts[1] + smooth) * allowed
    elif how == "random":
        trans, emis = rng.gamma(1.0, size=(t + 1, t + 1)), rng.gamma(1.0, size=(t, v)) * allowed
    else:
        trans = 1 + jitter * rng.random((t + 1, t + 1))
        emis = (1 + jitter * rng.random((t, v))) * allowed
    return normalised(Hmm(words, tags, trans, emis, allowed))


def tagged_counts(tagged: DataFrame, words: list[str], tags: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Transition and emission counts of ``tagged(seq_id, words, tags)``, for the ``supervised`` start: tags times tags and words come to the driver."""
    t, place, at = len(tags), {k: i for i, k in enumerate(tags)}, {w: i for i, w in enumerate(words)}
    trans, emis = np.zeros((t + 1, t + 1)), np.zeros((t, len(words)))
    # Equal neighbours in an array zipped with itself, one place on; null begins and ends.
    none = F.array(F.lit(None).cast("string"))
    pairs = tagged.select(F.explode(F.arrays_zip(F.concat(none, "tags").alias("a"), F.concat("tags", none).alias("b"))).alias("x")).groupBy("x.a", "x.b").count()
    for r in pairs.collect():
        trans[place.get(r.a, t), place.get(r.b, t)] += r["count"]
    for r in tagged.select(F.explode(F.arrays_zip("words", "tags")).alias("x")).groupBy("x.words", "x.tags").count().toLocalIterator():
        emis[place[r.tags], at[r.words]] += r["count"]
    return trans, emis


def normalised(hmm: Hmm) -> Hmm:
    trans = hmm.trans.astype(float).copy()
    trans[-1, -1] = 0.0
    return Hmm(hmm.words, hmm.tags, trans / trans.sum(axis=1, keepdims=True), hmm.emis / np.maximum(hmm.emis.sum(axis=1, keepdims=True), 1e-300), hmm.allowed)


def m_step(hmm: Hmm, transitions: np.ndarray, emissions: np.ndarray, prior_trans: float = 0.1, prior_emis: float = 0.1) -> Hmm:
    """Expected counts plus pseudocounts on what is permitted, normalised."""
    return normalised(Hmm(hmm.words, hmm.tags, transitions + prior_trans, (emissions + prior_emis) * hmm.allowed, hmm.allowed))


def log_prior(hmm: Hmm, prior_trans: float = 0.1, prior_emis: float = 0.1) -> float:
    """Log of the pseudocount prior, up to a constant."""
    t = np.log(np.maximum(hmm.trans, 1e-300))
    t[-1, -1] = 0
    return float(prior_trans * t.sum() + prior_emis * np.log(np.maximum(hmm.emis, 1e-300))[hmm.allowed].sum())


def hmm_arcs(hmm: Hmm) -> list[tuple[int, int, str, int, float]]:
    """The model as a transducer: ``src, dst, word, tag, weight``; for small models."""
    t = len(hmm.tags)
    return [(a, b, w, b, float(hmm.trans[a, b] * hmm.emis[b, j])) for a in range(t + 1) for b in range(t) for j, w in enumerate(hmm.words) if hmm.emis[b, j] > 0]


def best_permutation(found: np.ndarray, gold: np.ndarray, tags: int) -> np.ndarray:
    """Greedy many-to-one map from found tags to gold tags."""
    table = np.zeros((tags, tags), np.int64)
    np.add.at(table, (found, gold), 1)
    return table.argmax(axis=1)
