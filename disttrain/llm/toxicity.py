"""Toxicity as ordinal severity: a cumulative-link model on sparse word features.

P(grade <= j) = sigmoid(threshold_j - w.x): the weights are shared by all thresholds,
which are ordered.  Features are hashed lower-case words, kept when the share of
graded-up documents among those that have them is surely above the base share, with
log(1 + count) as value.  The model is fitted on at most ``most_rows`` labelled
documents, a documented bound; scoring covers every document and whole texts.

Defined cases: null texts have no features; null labels and labels without a document
are not learned from; without labels of both kinds nothing is toxic; documents labelled twice count twice;
rows that repeat a doc_id are scored, and learned from, each by its own text.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .arrow_text import NON_ALNUM, mix64, parts_of, release, row_slices, utf8, word_hashes

_BITS = 44


def word_counts(column: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For every row its distinct hashed words and their counts."""
    data, offsets = utf8(column)
    for i, j in row_slices(offsets):
        words, first = word_hashes(data, offsets[i : j + 1], NON_ALNUM)
        words = (words >> np.uint64(64 - _BITS)).astype(np.int64)
        for r in range(j - i):
            yield np.unique(words[first[r] : first[r + 1]], return_counts=True)


def _features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        both = list(word_counts(batch.column("text")))
        yield pa.RecordBatch.from_arrays([batch.column("grade"), pa.array([w.tobytes() for w, _ in both], pa.binary()), pa.array([c.astype("<u4").tobytes() for _, c in both], pa.binary())], ["grade", "words", "counts"])


@dataclass
class OrdinalModel:
    """Sorted feature hashes, their weights, and ordered thresholds."""

    features: np.ndarray
    weights: np.ndarray
    thresholds: np.ndarray

    def values(self, words: np.ndarray, counts: np.ndarray) -> float:
        if not len(self.features) or not len(words):
            return 0.0
        at = np.minimum(np.searchsorted(self.features, words), len(self.features) - 1)
        hit = self.features[at] == words
        return float(np.log1p(counts[hit]) @ self.weights[at[hit]])

    def grades(self, score: np.ndarray) -> np.ndarray:
        """Probabilities of grades 0..K for scores."""
        if not len(self.thresholds):
            return np.ones((len(score), 1))
        below = 1 / (1 + np.exp(np.clip(score[:, None] - self.thresholds[None, :], -500, 500)))
        below = np.concatenate([np.zeros((len(score), 1)), below, np.ones((len(score), 1))], axis=1)
        return np.diff(below, axis=1)


def fit_ordinal(rows: list[tuple[np.ndarray, np.ndarray]], y: np.ndarray, features: np.ndarray, l2: float = 0.1, steps: int = 400) -> OrdinalModel:
    """Maximum a-posteriori weights and thresholds by full-batch Adam."""
    top, n, d = int(y.max()), len(y), len(features)
    row, col, val = [], [], []
    for i, (w, c) in enumerate(rows):
        at = np.minimum(np.searchsorted(features, w), max(d - 1, 0))
        hit = np.flatnonzero(features[at] == w) if d else np.zeros(0, int)
        row.append(np.full(len(hit), i)), col.append(at[hit]), val.append(np.log1p(c[hit]))
    row, col, val = (np.concatenate(x) if x else np.zeros(0, int) for x in (row, col, val))
    share = np.array([(y <= j).mean() for j in range(top)]).clip(1e-3, 1 - 1e-3)
    start = np.log(share / (1 - share))
    # Free parameters: the first threshold and the logs of the gaps after it.
    free = np.concatenate([np.zeros(d), start[:1], np.log(np.maximum(np.diff(start), 1e-2))])
    m, v = np.zeros_like(free), np.zeros_like(free)
    low, high = (y - 1).clip(0), y.clip(0, top - 1)
    for step in range(1, steps + 1):
        w, gaps = free[:d], np.exp(free[d + 1 :])
        cut = free[d] + np.concatenate([[0.0], np.cumsum(gaps)])
        score = np.bincount(row, val * w[col], n)
        sig = 1 / (1 + np.exp(np.clip(score[:, None] - cut[None, :], -500, 500)))
        upper = np.where(y < top, sig[np.arange(n), high], 1.0)
        lower = np.where(y > 0, sig[np.arange(n), low], 0.0)
        p = np.maximum(upper - lower, 1e-9)
        du, dl = np.where(y < top, upper * (1 - upper), 0) / p, np.where(y > 0, lower * (1 - lower), 0) / p
        g_cut = np.bincount(high, du * (y < top), top) - np.bincount(low, dl * (y > 0), top)
        g_score = dl - du
        grad = np.concatenate([np.bincount(col, val * g_score[row], d) - l2 * w, [g_cut.sum()], np.cumsum(g_cut[::-1])[::-1][1:] * gaps]) / n
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad * grad
        free = free + 0.1 * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
    return OrdinalModel(features, free[:d], free[d] + np.concatenate([[0.0], np.cumsum(np.exp(free[d + 1 :]))]))


def representatives(rows: list[tuple[np.ndarray, np.ndarray]], bands: int = 10, width: int = 12) -> list[int]:
    """One row of each group of copies and near copies: words that only copies share say nothing of their label.

    Rows that agree on all minima of a band of word hashes are of one group.
    """
    root = list(range(len(rows)))

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    seeds = mix64(np.arange(1, bands * width + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    held: dict[bytes, int] = {}
    for i, (w, _) in enumerate(rows):
        if not len(w):
            continue
        low = mix64(w.astype(np.uint64)[None, :] ^ seeds[:, None]).min(axis=1).reshape(bands, width)
        for b in range(bands):
            j = held.setdefault(bytes([b]) + low[b].tobytes(), i)
            root[find(i)] = find(j)
    return [i for i in range(len(rows)) if find(i) == i]


def select_features(rows: list[tuple[np.ndarray, np.ndarray]], up: np.ndarray, least: int = 5, lift: float = 2.0) -> np.ndarray:
    """Sorted words whose documents are graded up surely (99.9 %) more than ``lift`` times the base share; the bounded sample bounds them."""
    if not len(rows):
        return np.zeros(0, np.int64)
    words, where = np.unique(np.concatenate([w for w, _ in rows]), return_inverse=True)
    flag = np.repeat(up.astype(float), [len(w) for w, _ in rows])
    n, k = np.bincount(where), np.bincount(where, flag)
    z, p = 3.3, k / np.maximum(n, 1)
    sure = (p + z * z / (2 * n) - z * np.sqrt(p * (1 - p) / n + z * z / (4 * n * n))) / (1 + z * z / n)
    base = up.mean()
    good = np.flatnonzero((n >= least) & (sure > min(lift * base, (1 + base) / 2)))
    return np.sort(words[good])


@dataclass(frozen=True)
class Toxicity:
    most_rows: int = 10_000
    grades: int = 3
    reject: float = 0.5

    def train(self, docs: DataFrame, labels: DataFrame) -> OrdinalModel:
        """Fit on a hash sample of the labelled documents.

        Labels are 0 or 1; toxic documents are graded 1 to ``grades`` by how much of
        the evidence words they hold, at quantiles of the toxic documents.
        """
        labels = labels.where("doc_id is not null and toxic is not null").select(F.col("doc_id").cast("long").alias("__id"), F.col("toxic").cast("int").alias("grade"))
        labels = labels.withColumn("h", F.expr("pmod(xxhash64(__id, 'toxicity'), 1048576)"))
        known = labels.count()
        part = min(1.0, 1.2 * self.most_rows / max(known, 1))
        # At most most_rows pairs of integers: the bound that lets this side be broadcast.
        chosen = labels.where(F.col("h") < int(part * 1048576) + 1).orderBy("h", "__id", "grade").limit(self.most_rows).select("__id", "grade")
        sample = docs.select(F.col("doc_id").cast("long").alias("__doc"), F.col("text").cast("string").alias("text")).join(F.broadcast(chosen), F.col("__doc") == F.col("__id")).select("__doc", "text", "grade")
        found = sample.select("grade", "text").mapInArrow(_features, "grade int, words binary, counts binary").collect()
        found = sorted((int(r.grade > 0), bytes(r.words), bytes(r.counts)) for r in found)
        rows = [(np.frombuffer(w, np.int64), np.frombuffer(c, "<u4").astype(float)) for _, w, c in found]
        up = np.array([g for g, _, _ in found], bool)
        own = representatives(rows)
        rows, up = [rows[i] for i in own], up[own]
        if not len(up) or up.all() or not up.any():
            return OrdinalModel(np.zeros(0, np.int64), np.zeros(0), np.zeros(0))
        features = select_features(rows, up)
        evidence = np.array([c[np.isin(w, features)].sum() for w, c in rows])
        seen = evidence[up & (evidence > 0)]
        cuts = np.unique(np.quantile(seen, [k / self.grades for k in range(1, self.grades)])) if len(seen) else []
        grade = up * (1 + sum((evidence > c).astype(int) for c in cuts)) if len(cuts) else up.astype(int)
        _, grade = np.unique(grade, return_inverse=True)
        return fit_ordinal(rows, grade, features)

    def scorer(self, model: OrdinalModel):
        def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in (part for whole in batches for part in parts_of(whole, 1024)):
                p = model.grades(np.array([model.values(w, c) for w, c in word_counts(batch.column("text"))]))
                expected, up = p @ np.arange(p.shape[1]), 1 - p[:, 0]
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(expected, pa.float64()), pa.array(p.argmax(axis=1), pa.int32()), pa.array(up, pa.float64()), pa.array(up >= self.reject), pa.array(up < self.reject)], ["doc_id", "expected_severity", "grade", "p_toxic", "toxic", "kept"])

        return score

    def score(self, docs: DataFrame, labels: DataFrame) -> DataFrame:
        """Rows ``doc_id, expected_severity, grade, p_toxic, toxic, kept``, one for each document."""
        model = self.train(docs, labels)
        narrow = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
        return narrow.mapInArrow(self.scorer(model), "doc_id long, expected_severity double, grade int, p_toxic double, toxic boolean, kept boolean")

    def keep_clean(self, docs: DataFrame, labels: DataFrame) -> DataFrame:
        """``docs`` without the documents that are more likely toxic than ``reject``; same columns, one pass, no shuffle."""
        model, reject = self.train(docs, labels), self.reject

        def clean(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in (part for whole in batches for part in parts_of(whole, 1024)):
                p = model.grades(np.array([model.values(w, c) for w, c in word_counts(batch.column("text"))]))
                yield batch.filter(pa.array(1 - p[:, 0] < reject))
            release()

        return docs.mapInArrow(clean, docs.schema)
