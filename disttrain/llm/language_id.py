"""Language identification by nearest centroid.

Texts become TF-IDF vectors of hashed byte 2- and 3-grams of their lower-case letters,
scaled to length one.  Each language has several centroids, clustered by cosine; a text
gets the language of the centroid of greatest cosine and is marked as rejected when it
is further from it than nearly all of the centroid's own texts were.  Centroids are
fitted on at most ``per_language`` texts of each language and ``most_rows`` in all.

Defined cases: a text that is null or has no letter is ``und`` with score 0; rows of null
language or null doc_id are not learned from; without any language all texts are ``und``;
rows that repeat a doc_id are predicted each by its own text.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .arrow_text import row_slices, utf8

_DIM = 4096
_SPREAD = np.array([(i * 2654435761) % 2**32 for i in range(256)], np.uint32)
#: Bytes below 128 that are no letters all count as one space.
_LETTER = np.array([i if i >= 128 or chr(i).isalpha() else 32 for i in range(256)], np.uint8)


def gram_counts(column: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Row ranges with their gram counts (rows x dimensions) and whether each row has a letter."""
    data, offsets = utf8(pc.utf8_lower(column.cast(pa.large_string())))
    for i, j in row_slices(offsets, 1 << 19):
        for a in range(i, j, 128):
            b = min(j, a + 128)
            block = _LETTER[data[offsets[a] : offsets[b]]]
            row = np.repeat(np.arange(b - a), np.diff(offsets[a : b + 1]))
            code = _SPREAD[block]
            counts = np.zeros((b - a) * _DIM)
            for k in (2, 3):
                if len(block) < k:
                    continue
                h = code[: len(code) - k + 1].copy()
                blank = block[: len(h)] == 32
                for s in range(1, k):
                    h = (h * np.uint32(0x01000193)) ^ code[s : len(h) + s]
                    blank &= block[s : len(h) + s] == 32
                h ^= h >> np.uint32(15)
                h *= np.uint32(0x2C1B3C6D)
                own = (row[: len(h)] == row[k - 1 :]) & ~blank
                counts += np.bincount(row[: len(h)][own] * _DIM + (h[own] >> np.uint32(20)).astype(np.int64), minlength=(b - a) * _DIM)
            plain = np.bincount(row[(block != 32) & (block < 128)], minlength=b - a) > 0
            yield a, b, counts.reshape(b - a, _DIM), plain


def _collect(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        coded = [x.astype("<u4").tobytes() for _, _, c, _ in gram_counts(batch.column("text")) for x in c]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("lang"), pa.array(coded, pa.binary())], ["doc_id", "lang", "counts"])


@dataclass
class Centroids:
    langs: list[str]
    owner: np.ndarray
    matrix: np.ndarray
    idf: np.ndarray
    least: np.ndarray

    def vectors(self, counts: np.ndarray) -> np.ndarray:
        x = np.log1p(counts) * self.idf
        return (x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)).astype(np.float32)


def cluster(x: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    """Unit centroids of unit vectors: farthest-first starts, then means by cosine."""
    centres = [x[0]]
    while len(centres) < min(k, len(x)):
        centres.append(x[np.argmin((x @ np.array(centres).T).max(axis=1))])
    c = np.array(centres)
    for _ in range(rounds):
        own = (x @ c.T).argmax(axis=1)
        c = np.array([x[own == i].sum(axis=0) if (own == i).any() else c[i] for i in range(len(c))])
        c /= np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-12)
    return c


@dataclass(frozen=True)
class LanguageId:
    per_language: int = 500
    most_rows: int = 4000
    most_languages: int = 2000
    clusters: int = 4
    share: float = 0.005

    def train(self, docs: DataFrame) -> Centroids | None:
        """Fit on ``docs(doc_id, text, lang)``, a hash sample of each language."""
        rows = docs.where("lang is not null and doc_id is not null and text is not null").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
        sizes = rows.groupBy("lang").count().limit(self.most_languages + 1).collect()
        if not sizes:
            return None
        if len(sizes) > self.most_languages:
            raise ValueError(f"more than {self.most_languages} languages")
        each = max(1, min(self.per_language, self.most_rows // len(sizes)))
        shares = docs.sparkSession.createDataFrame([(r["lang"], min(1.0, each / r["count"])) for r in sizes], "lang string, __share double")
        rows = rows.join(F.broadcast(shares), "lang").select("doc_id", "text", "lang", "__share")
        place = F.expr("pmod(xxhash64(doc_id, 'language'), 1048576)") / 1048576
        found = sorted(((r.lang, r.doc_id, bytes(r.counts)) for r in rows.where(place < F.col("__share")).select("doc_id", "lang", "text").mapInArrow(_collect, "doc_id long, lang string, counts binary").collect()), key=lambda r: r[:2])
        if not found:
            return None
        counts = np.array([np.frombuffer(b, "<u4") for _, _, b in found], np.float32)
        tags, langs = np.array([k for k, _, _ in found]), sorted({k for k, _, _ in found})
        model = Centroids(langs, np.zeros(0, int), np.zeros((0, _DIM)), np.log((1 + len(counts)) / (1 + (counts > 0).sum(axis=0))) + 1, np.zeros(0))
        x = model.vectors(counts)
        x = x[(full := counts.any(axis=1))]
        tags = tags[full]
        matrix, owner, least = [], [], []
        for i, k in enumerate(langs):
            mine = x[tags == k]
            if not len(mine):
                continue
            c = cluster(mine, self.clusters)
            near = mine @ c.T
            for j in range(len(c)):
                own = near[near.argmax(axis=1) == j, j]
                least.append(float(np.quantile(own, self.share)) if len(own) else 1.0)
            matrix.append(c)
            owner += [i] * len(c)
        if not matrix:
            return None
        model.matrix, model.owner, model.least = np.concatenate(matrix).astype(np.float32), np.array(owner), np.array(least)
        return model

    def predict(self, docs: DataFrame, model: Centroids | None) -> DataFrame:
        """Rows ``doc_id, lang_pred, score, rejected``."""

        def nearest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                column, tags, scores, far = batch.column("text"), [], [], []
                for a, b, counts, plain in gram_counts(column):
                    letters = plain | np.array([not p and any(ch.isalpha() for ch in column[a + i].as_py() or "") for i, p in enumerate(plain)])
                    if model is None:
                        tags += [None if letter else "und" for letter in letters]
                        scores += [0.0] * len(letters)
                        far += [True] * len(letters)
                        continue
                    near = model.vectors(counts) @ model.matrix.T
                    best = near.argmax(axis=1)
                    top = np.clip(near[np.arange(len(best)), best].astype(float), 0, 1)
                    tags += [model.langs[model.owner[j]] if letter else "und" for j, letter in zip(best, letters, strict=True)]
                    scores += list(np.where(letters, top, 0.0))
                    far += list(~letters | (top < model.least[best]))
                tags = [t or "und" for t in tags]
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(tags, pa.string()), pa.array(scores, pa.float64()), pa.array(far, pa.bool_())], ["doc_id", "lang_pred", "score", "rejected"])

        narrow = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
        return narrow.mapInArrow(nearest, "doc_id long, lang_pred string, score double, rejected boolean")
