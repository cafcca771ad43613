"""Near-duplicate detection: circulant MinHash, banding, exact Jaccard confirmation.

Two permutations make all coordinates of a signature: the first spreads a shingle
over the ring of 32-bit integers, the second, shifted round the ring by k, gives
coordinate k.  Documents that share a whole band are candidates; a link is made only
when the full shingle sets reach the threshold.

Candidates that hang together by shared bands form a clump.  A clump of bounded size is
one group, in which all pairs are confirmed at once; one of a few such sizes is cut into
blocks, and each pair of blocks is a group.  A larger clump first has its documents compared with the smallest id of their buckets, in groups of bounded size;
while it still falls apart, all its pairs, or all pairs of its open buckets if those are
fewer, are compared in pairs of blocks.  No cap applies: every candidate pair of a clump
is confirmed or refuted on full sets, or connected already.

Rows are documents: a node is a distinct shingle set, whatever doc_ids hold it.

Defined cases: null texts and texts without words have an empty set and are linked
with nothing; rows of equal sets are one node; rows that repeat a doc_id are linked by their
own texts alone, and ``component_id`` is the smallest doc_id among the rows that are reached; a
row without doc_id is linked with nothing and stays.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .arrow_text import U64, parts_of, release, shingle_sets
from .components import connected_components
from .rows import without
from .storage import discard, settle


@dataclass(frozen=True)
class NearDedup:
    """Shingle width, threshold as a whole percentage, and the banding.

    With 32 bands of 4 rows a pair at 0.80 is missed with probability 5e-8, with 26 of 5
    a pair at 0.85 with 3e-7.
    """

    words: int = 5
    percent: int = 80
    bands: int = 32
    rows: int = 4
    group: int = 1000
    group_shingles: int = 400_000

    def signature(self, hashes: np.ndarray) -> np.ndarray:
        """Coordinates of one non-empty set of 64-bit shingle hashes."""
        ring = (hashes >> np.uint64(32)).astype(np.uint32)
        shift = np.arange(self.bands * self.rows, dtype=np.uint32)[:, None]
        low = np.full(len(shift), 0xFFFFFFFF, np.uint32)
        for i in range(0, len(ring), 512):
            x = ring[None, i : i + 512] + shift
            t = x >> np.uint32(16)
            x ^= t
            x *= np.uint32(0x7FEB352D)
            np.right_shift(x, np.uint32(15), out=t)
            x ^= t
            x *= np.uint32(0x846CA68B)
            np.right_shift(x, np.uint32(16), out=t)
            x ^= t
            np.minimum(low, x.min(axis=1), out=low)
        return low

    def band_values(self, signature: np.ndarray) -> np.ndarray:
        """One 64-bit value for each band."""
        part = signature.reshape(self.bands, self.rows).astype(np.uint64)
        out = np.arange(1, self.bands + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        for j in range(self.rows):
            out = (out ^ part[:, j]) * np.uint64(0xD6E8FEB86659FD93)
            out ^= out >> np.uint64(32)
        return out.view(np.int64)

    # -- Arrow functions that run on the executors

    @staticmethod
    def _key(s: np.ndarray) -> bytes | None:
        return blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None

    def describe(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Size, key and band values of every row's set, beside its doc_id and the hash of its text."""
        for batch in (part for whole in batches for part in parts_of(whole, 512)):
            n, key, bands = [], [], []
            for _, s in shingle_sets(batch.column("text"), self.words):
                n.append(len(s))
                key.append(self._key(s))
                bands.append(self.band_values(self.signature(s)) if len(s) else None)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("h"), pa.array(n, pa.int64()), pa.array(key, pa.binary()), pa.array(bands, pa.list_(pa.int64()))], ["doc_id", "h", "n_shingles", "set_key", "bands"])
        release()

    def gather(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The whole sets of texts, as sorted 64-bit hashes."""
        for batch in (part for whole in batches for part in parts_of(whole)):
            sets = [s for _, s in shingle_sets(batch.column("text"), self.words)]
            yield pa.RecordBatch.from_arrays([pa.array([self._key(s) for s in sets], pa.binary()), pa.array([s.tobytes() for s in sets], pa.binary())], ["set_key", "shingles"])
        release()

    def confirm(self, table: pa.Table) -> pa.Table:
        """Nodes of one bounded group with the smallest id that their links in the group reach.

        ``part`` says which block of a pair a row is from; in a pair of two blocks only
        pairs across them are looked at.  Intersections are exact counts of common shingles.
        """
        ids, part = table.column("id").to_numpy(), table.column("part").to_numpy()
        order = np.argsort(ids, kind="stable")
        sets = [np.frombuffer(table.column("shingles")[int(i)].as_buffer(), U64) for i in order]
        ids, part = ids[order], part[order]
        n = np.array([len(s) for s in sets], np.int64)
        two = part.min() != part.max()
        a = np.flatnonzero(part == part.min())
        b = np.flatnonzero(part == part.max()) if two else a
        both = self._common(sets, a, b)
        linked = 100 * both.astype(np.int64) >= self.percent * (n[a][:, None] + n[b][None, :] - both)
        i, j = np.nonzero(linked)
        i, j = a[i], b[j]
        del both, linked
        label = np.arange(len(ids))
        while True:
            low = label.copy()
            np.minimum.at(low, i, label[j])
            np.minimum.at(low, j, label[i])
            low = low[low]
            if (low == label).all():
                break
            label = low
        if len(ids) > 300:
            release()
        moved = np.flatnonzero(label != np.arange(len(ids)))
        return pa.table({"a": pa.array(ids[moved], pa.int64()), "b": pa.array(ids[label[moved]], pa.int64())})

    @staticmethod
    def _common(sets: list[np.ndarray], a: np.ndarray, b: np.ndarray, width: int = 1024) -> np.ndarray:
        """Numbers of common elements of the sets ``a`` with the sets ``b``: products of 0/1 matrices, some shared elements at a time."""
        every = np.unique(np.concatenate([a, b]))
        value = np.concatenate([sets[i] for i in every])
        order = np.argsort(value)
        value = value[order]
        row = np.repeat(every.astype(np.int32), [len(sets[i]) for i in every])[order]
        del order
        fresh = np.ones(len(value) + 1, bool)
        np.not_equal(value[1:], value[:-1], out=fresh[1:-1])
        # Elements that one set alone has take part in no intersection.
        shared = ~(fresh[:-1] & fresh[1:])
        column = (np.cumsum(fresh[:-1][shared]) - 1).astype(np.int32)
        row = row[shared]
        del value, fresh, shared
        place_a, place_b = (np.full(len(sets), -1, np.int32) for _ in range(2))
        place_a[a], place_b[b] = np.arange(len(a)), np.arange(len(b))
        both = np.zeros((len(a), len(b)), np.float32)
        for low in range(0, int(column[-1]) + 1 if len(column) else 0, width):
            i, j = np.searchsorted(column, [low, low + width])
            x, y = np.zeros((len(a), width), np.float32), np.zeros((len(b), width), np.float32)
            for place, out in ((place_a, x), (place_b, y)):
                at = place[row[i:j]]
                held = at >= 0
                out[at[held], column[i:j][held] - low] = 1
            both += x @ y.T
        # Counts below 2**24 are exact in single precision; a set of a group is smaller or alone.
        return both.astype(np.int32)

    # -- the distributed plan

    def _labelled(self, docs: DataFrame) -> DataFrame:
        """Rows ``doc_id, h, n_shingles, node_label, component_id``, one for each row; ``h`` is the hash of the text."""
        docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
        described = settle(docs.select("doc_id", F.xxhash64("text").alias("h"), "text").mapInArrow(self.describe, "doc_id long, h long, n_shingles long, set_key binary, bands array<long>"))
        nodes = described.where("set_key is not null and doc_id is not null").groupBy("set_key").agg(F.min("doc_id").alias("low_doc"), F.first("bands").alias("bands"), F.first("n_shingles").alias("n_shingles"))
        # Numbers are given once and written, so that every later reader sees the same.
        first = settle(nodes.select(F.monotonically_increasing_id().alias("id"), "*"))
        spread = first.select("id", F.explode("bands").alias("bucket"))
        shared = spread.groupBy("bucket").agg(F.min("id").alias("low"), F.max("id").alias("high")).where("low < high")
        rows = settle(spread.join(shared, "bucket").select("bucket", "id", "low"))
        clumps = settle(connected_components(rows.select(F.col("id").alias("a"), F.col("low").alias("b"))).select("id", F.col("label").alias("clump")))
        # Every candidate's set is made once more, from the texts of its smallest doc_id; copies of other texts fall off at the key.
        weighed = settle(clumps.join(first.select("id", "n_shingles", "set_key", "low_doc"), "id"))
        wanted = docs.join(weighed.select("low_doc").distinct(), docs["doc_id"] == F.col("low_doc"), "left_semi").select("text")
        sets = wanted.mapInArrow(self.gather, "set_key binary, shingles binary").join(weighed.select("set_key", "id"), "set_key")
        sets = settle(sets.groupBy("id").agg(F.first("shingles").alias("shingles")))
        size = settle(weighed.groupBy("clump").agg(self._cuts().alias("cuts"), F.count("*").alias("members")))
        # In blocks a document is read once for each block, from its buckets up to once for each band.
        moderate = weighed.join(size.where(F.col("cuts") <= self.bands), "clump").select(F.col("clump").cast("string").alias("key"), "id", "cuts")
        links = self._confirmed(self._block_pairs(moderate), sets)
        large = settle(weighed.join(size.where(F.col("cuts") > self.bands), "clump").select("clump", "id", "n_shingles", "cuts", "members"))
        if not large.isEmpty():
            links = links.unionByName(self._large_clumps(large, rows, sets))
        labels = connected_components(links)
        labelled = settle(first.join(labels, "id", "left").select("set_key", "low_doc", F.coalesce("label", "id").alias("node_label")))
        lowest = labelled.groupBy("node_label").agg(F.min("low_doc").alias("component_id"))
        by_set = settle(labelled.join(lowest, "node_label").select("set_key", "node_label", "component_id"))
        out = described.select("doc_id", "h", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.col("set_key")).alias("set_key")).join(by_set, "set_key", "left")
        out = settle(out.select("doc_id", "h", "n_shingles", "node_label", F.coalesce("component_id", "doc_id").alias("component_id")))
        discard(described, first, rows, clumps, weighed, sets, size, large, labelled, by_set)
        return out

    def link(self, docs: DataFrame) -> DataFrame:
        """Rows ``doc_id, n_shingles, component_id, kept``, one for each row of ``docs``."""
        return self._labelled(docs).select("doc_id", "n_shingles", "component_id", F.col("component_id").eqNullSafe(F.col("doc_id")).alias("kept"))

    def _cuts(self) -> F.Column:
        return F.greatest(F.ceil(F.count("*") / self.group), F.ceil(F.sum("n_shingles") / self.group_shingles)).cast("int")

    @staticmethod
    def _block_pairs(rows: DataFrame) -> DataFrame:
        """``rows(key, id, cuts)`` dealt to groups, one for each pair of the key's blocks, a block with itself among them."""
        rows = rows.withColumn("cut", F.expr("cast(pmod(xxhash64(id, 1), cuts) as int)")).withColumn("other", F.explode(F.expr("sequence(0, cuts - 1)")))
        return rows.select(F.concat_ws(":", "key", F.least("cut", "other"), F.greatest("cut", "other")).alias("group"), "id", F.when(F.col("cut") <= F.col("other"), 0).otherwise(1).alias("part"))

    def _large_clumps(self, large: DataFrame, rows: DataFrame, sets: DataFrame) -> DataFrame:
        """Links of ``large(clump, id, n_shingles, cuts, members)``, clumps that exceed a group."""
        held = large.select("id", "clump", "n_shingles")
        rows = settle(rows.join(held, "id"))
        star = rows.groupBy("id", "n_shingles").agg(F.min("low").alias("pivot")).where("pivot < id")
        star = settle(star.join(star.groupBy("pivot").agg(self._cuts().alias("cuts")), "pivot").select("pivot", F.expr("pmod(xxhash64(id), cuts)").alias("cut"), "id"))
        whole_star = star.unionByName(star.select("pivot", "cut").distinct().withColumn("id", F.col("pivot")))
        links = self._confirmed(whole_star.select(F.concat_ws(":", "pivot", "cut").alias("group"), "id", F.lit(0).alias("part")), sets)
        labels = connected_components(links)
        labelled = settle(large.join(labels, "id", "left").select("clump", "id", "n_shingles", "cuts", F.coalesce("label", "id").alias("comp")))
        # What still holds several components: whole clumps, and their buckets.
        open_clumps = labelled.groupBy("clump").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.expr("count(*) * first(cuts)").alias("by_clump")).where("lo < hi")
        in_bucket = rows.select("bucket", "clump", "id", "n_shingles").join(labelled.select("id", "comp"), "id")
        buckets = in_bucket.groupBy("bucket", "clump").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), self._cuts().alias("cuts"), F.count("*").alias("m")).where("lo < hi")
        by_bucket = buckets.groupBy("clump").agg(F.sum(F.col("m") * F.col("cuts")).alias("by_bucket"))
        way = settle(open_clumps.join(by_bucket, "clump").select("clump", F.expr("by_clump <= by_bucket").alias("whole")))
        whole = labelled.join(way.where("whole"), "clump").select(F.concat(F.lit("c"), "clump").alias("key"), "id", "cuts")
        split = in_bucket.join(buckets.join(way.where("not whole"), "clump").select("bucket", "cuts"), "bucket").select(F.concat(F.lit("b"), "bucket").alias("key"), "id", "cuts")
        links = links.unionByName(self._confirmed(self._block_pairs(whole.unionByName(split)), sets))
        discard(rows, star, labelled, way)
        return links

    def _confirmed(self, groups: DataFrame, sets: DataFrame) -> DataFrame:
        full = groups.join(sets, "id").select("group", "id", "part", "shingles")
        return settle(full.groupBy("group").applyInArrow(lambda t: self.confirm(t), "a long, b long"))

    def drop(self, docs: DataFrame) -> DataFrame:
        """``docs`` with one row of each group, the one of smallest doc_id (of smallest text hash among rows that repeat it); same columns."""
        rows = self._labelled(docs)
        best = rows.where("node_label is not null").groupBy("node_label").agg(F.min(F.struct("doc_id", "h")).alias("best"))
        judged = rows.where("node_label is not null").join(best, "node_label").groupBy("doc_id", "h").agg(F.first(F.expr("struct(doc_id, h) = best")).alias("stays"), F.count("*").alias("times"))
        judged = settle(judged.where("not stays or times > 1"))
        return without(docs, F.xxhash64(F.col("text").cast("string")), judged.where("not stays"), judged.where("stays"))
