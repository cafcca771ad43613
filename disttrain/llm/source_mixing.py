"""Mixing sources to target weights with a splitting tree of exact block quotas.

Each source's documents fall into blocks by a keyed hash, which is a random
permutation of the source.  A source gives whole passes and then a prefix of its
permuted blocks, the last block cut between two documents.  The exact number of
blocks of every source is split among output shards by a binary tree of multivariate
hypergeometric draws, every shard takes its own consecutive, hence disjoint, blocks of
the permutation, and orders its documents by a second hash.

Defined cases: null texts have size 0; null is a source, the last; a source without words
has target 0; an empty table gives an empty mix; the rows of one doc_id in a source are one unit
of the permutation, taken alike, and each is one output row; rows without doc_id are units by their text.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from itertools import cycle

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql import Window

from .storage import settle


def words(text) -> F.Column:
    """Number of runs of anything but ASCII white space."""
    return F.coalesce(F.regexp_count(text.cast("string"), F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def capped_shares(sizes: list[int], weights: list[float], total: float, most: float) -> list[float]:
    """Shares of ``total`` by weight, none above ``most`` times its size; excess is shared again by weight."""
    out, open_, left = [0.0] * len(sizes), set(range(len(sizes))), total
    while open_:
        unit = left / sum(weights[i] for i in open_)
        over = {i for i in open_ if unit * weights[i] >= most * sizes[i]}
        if not over:
            for i in open_:
                out[i] = unit * weights[i]
            break
        for i in over:
            out[i] = float(most * sizes[i])
        left -= sum(out[i] for i in over)
        open_ -= over
    return out


def split_quotas(quotas: np.ndarray, shards: int, seed: int) -> np.ndarray:
    """Quotas of each source (rows) for each shard (columns): halves of the shards share by hypergeometric draws."""
    out = np.zeros((len(quotas), shards), np.int64)

    def down(left: np.ndarray, first: int, count: int, path: int) -> None:
        if count == 1:
            out[:, first] = left
            return
        half = count // 2
        rng = np.random.default_rng([seed, path])
        whole, rest, take = left.sum(), left.sum(), int(left.sum() * half // count)
        part = np.zeros_like(left)
        for i, n in enumerate(left):
            rest -= n
            if n and take:
                part[i] = _hypergeometric(rng, int(n), int(rest), take)
                take -= part[i]
        assert part.sum() <= whole
        down(part, first, half, 2 * path)
        down(left - part, first + half, count - half, 2 * path + 1)

    down(quotas.astype(np.int64), 0, shards, 1)
    return out


def _hypergeometric(rng: np.random.Generator, good: int, bad: int, sample: int) -> int:
    if not bad:
        return min(good, sample)
    return int(rng.hypergeometric(good, bad, sample))


def _shard() -> F.Column:
    """A draw is a block of a pass; shards own consecutive draws."""
    return F.expr("case when __pass is not null then size(filter(__uppers, u -> u <= cast(__pass as bigint) * __blocks + __block)) end")


@dataclass(frozen=True)
class SourceMix:
    weights: tuple[float, ...] = (5, 2, 1)
    share: float = 1.5
    most: float = 2.0
    shards: int = 16
    seed: int = 7
    block_documents: int = 32
    most_blocks: int = 1 << 16
    most_sources: int = 1_000_000

    def plan(self, docs: DataFrame) -> DataFrame:
        """``docs`` with sizes, their source's figures, the times each is taken and where each shard's blocks end."""
        spark = docs.sparkSession
        own = docs.columns
        docs = docs.select(*(F.col(f"`{c}`") for c in own), words(F.col("text")).alias("__size"))
        # Sizes are read off the whole texts once; everything after it is narrow.
        unit = F.expr("if(`doc_id` is null, xxhash64(`text`, 1), xxhash64(cast(`doc_id` as bigint)))")
        narrow = settle(docs.select(unit.alias("__id"), F.col("source").alias("__source"), "__size"))
        found = narrow.groupBy("__source").agg(F.sum("__size").alias("s"), F.count("*").alias("n")).limit(self.most_sources + 1).collect()
        if len(found) > self.most_sources:
            raise ValueError(f"{len(found)} sources: shares are settled on the driver for {self.most_sources} at most")
        found.sort(key=lambda r: (r[0] is None, (r[0] or "").encode()))
        sizes = [int(r.s) for r in found]
        weights = [w for _, w in zip(found, cycle(self.weights), strict=False)]
        targets = capped_shares(sizes, weights, self.share * sum(sizes), self.most)
        figures = []
        for k, (r, s, t) in enumerate(zip(found, sizes, targets, strict=True)):
            blocks = max(1, min(self.most_blocks, math.ceil(r.n / self.block_documents)))
            passes = min(int(self.most), int((t + 1e-6) // s)) if s else 0
            figures.append((k, r[0], s, float(t), blocks, passes, float(max(0.0, t - passes * s))))
        kind = T.StructType.fromDDL("__k int, __name string, source_size long, target double, __blocks long, __passes int, __rest double")
        table = spark.createDataFrame(figures, kind)
        small = F.broadcast if len(figures) <= 100_000 else (lambda x: x)
        block = F.expr(f"pmod(xxhash64({self.seed}, __id), __blocks)")
        rows = narrow.join(small(table), narrow["__source"].eqNullSafe(table["__name"])).withColumn("__block", block)
        sums = rows.where("__rest > 0").groupBy("__k", "__block", "__rest").agg(F.sum("__size").alias("b"))
        upto = Window.partitionBy("__k").orderBy("__block").rowsBetween(Window.unboundedPreceding, 0)
        last = sums.withColumn("c", F.sum("b").over(upto)).where("c > __rest").groupBy("__k").agg(F.min(F.struct("__block", F.expr("c - b").alias("before"))).alias("x"))
        last = settle(last.select("__k", F.col("x.__block").alias("__last"), F.col("x.before").alias("before")))
        inside = rows.join(small(last), "__k").where("__block = __last").groupBy("__k", "__id", "before", "__rest").agg(F.sum("__size").alias("__size"))
        order = Window.partitionBy("__k").orderBy(F.xxhash64(F.lit(self.seed + 1), "__id"), "__id").rowsBetween(Window.unboundedPreceding, 0)
        inside = inside.withColumn("c", F.col("before") + F.sum("__size").over(order))
        # A cut just after the document that lies nearest to the target.
        chosen = settle(inside.where("c - __size / 2 <= __rest").select("__k", F.col("__id").alias("__chosen")))
        ends = {r[0]: r[1] for r in last.collect()}
        quotas = np.array([f[4] * f[5] + (ends.get(f[0], f[4] - 1) + 1 if f[6] > 0 else 0) for f in figures], np.int64)
        dealt = split_quotas(quotas, self.shards, self.seed) if len(quotas) else np.zeros((0, self.shards), np.int64)
        upper = np.cumsum(dealt, axis=1)
        # Sources times shards numbers: the end of each shard's blocks in the source's permutation.
        ends_table = spark.createDataFrame([(k, [int(x) for x in upper[k]]) for k in range(len(quotas))], "__w int, __uppers array<long>")
        meta = table.join(last.select(F.col("__k").alias("__j"), "__last"), F.col("__k") == F.col("__j"), "left").drop("__j").join(ends_table, F.col("__k") == F.col("__w")).drop("__w")
        planned = docs.withColumn("__unit", unit).join(small(meta), docs["source"].eqNullSafe(meta["__name"])).withColumn("__block", F.expr(f"pmod(xxhash64({self.seed}, __unit), __blocks)"))
        planned = planned.join(chosen.withColumnRenamed("__k", "__j"), (F.col("__k") == F.col("__j")) & (F.col("__block") == F.col("__last")) & (F.col("__unit") == F.col("__chosen")), "left")
        part = F.when(F.col("__rest") <= 0, 0).when(F.col("__last").isNull() | (F.col("__block") < F.col("__last")) | F.col("__j").isNotNull(), 1).otherwise(0)
        return planned.withColumn("__times", F.col("__passes") + part)

    def draws(self, docs: DataFrame) -> DataFrame:
        """One row for each time a document is taken: its key, pass, shard and place key in the shard.  Documents not taken have one row of null pass."""
        planned = self.plan(docs.select("doc_id", "source", "text"))
        rows = planned.select("doc_id", "source_size", "target", F.col("__size").alias("size"), "__unit", "__blocks", "__block", "__uppers", F.explode_outer(F.when(F.col("__times") > 0, F.expr("sequence(0, __times - 1)"))).alias("__pass"))
        return rows.select("doc_id", "size", "source_size", "target", F.col("__pass").alias("pass"), _shard().alias("shard"), self._place().alias("place"))

    def _place(self) -> F.Column:
        return F.xxhash64(F.lit(self.seed + 2), "__unit", "__pass")

    def digest(self, docs: DataFrame) -> DataFrame:
        """Rows ``doc_id, size, source_size, target, taken, shards``, one for each row of ``docs``."""
        planned = self.plan(docs.select("doc_id", "source", "text"))
        drawn = F.expr("array_sort(transform(sequence(0, __times - 1), p -> size(filter(__uppers, u -> u <= cast(p as bigint) * __blocks + __block))))")
        shards = F.when(F.col("__times") > 0, drawn).otherwise(F.expr("cast(array() as array<int>)"))
        return planned.select("doc_id", F.col("__size").alias("size"), "source_size", "target", (F.col("__times") * F.col("__size")).cast("long").alias("taken"), shards.alias("shards"))

    def mix(self, docs: DataFrame) -> DataFrame:
        """The mixed documents with the columns of ``docs``; a document taken twice is two rows.

        Rows come in shards, in each shard by the place key.
        """
        rows = self.plan(docs).where("__times > 0").withColumn("__pass", F.explode(F.expr("sequence(0, __times - 1)")))
        rows = rows.select(*(F.col(f"`{c}`") for c in docs.columns), _shard().alias("__shard"), self._place().alias("__place"))
        return rows.repartitionByRange("__shard", "__place").sortWithinPartitions("__shard", "__place").select(*docs.columns)
