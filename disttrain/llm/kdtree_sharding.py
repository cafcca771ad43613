"""K-d tree sharding: distributed weighted medians along the widest metadata dimension.

Points are groups of equal texts with their total bytes as weight, so copies stay in
one shard.  A node that must give k shards is split at the weighted quantile
floor(k/2)/k of the dimension in which its points spread widest; all nodes of a level
are split together, by histograms that narrow down to the cut.  Ties on the dimension
are cut by a hash of the group.

Defined cases: null texts have 8 bytes and form one group; null metadata count as the least
value; a group larger than a shard fills one shard alone; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .storage import settle

_DIMENSIONS = ("d0", "d1", "d2", "d3")


def _code(column: str):
    """The first bytes of a string as an order-keeping integer."""
    return F.expr(f"coalesce(cast(conv(rpad(substr(hex(encode(cast({column} as string), 'utf-8')), 1, 12), 12, '0'), 16, 10) as bigint), 0)")


def points_of(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Narrow rows of the documents, and one weighted point for each distinct text."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    rows = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        (F.octet_length(text) + 8).cast("long").alias("size"),
        F.crc32(F.encode(text, "utf-8")).cast("long").alias("text_crc32"),
        F.xxhash64(text, F.col("text").isNull()).alias("g"),
        F.char_length(text).cast("long").alias("d0"),
        _code("source").alias("d1"),
        _code("lang").alias("d2"),
        F.coalesce(F.col("doc_id").cast("long"), F.lit(0)).alias("d3"),
    )
    rows = settle(rows)
    key = ["g", "text_crc32", "d0"]
    points = rows.groupBy(*key).agg(F.sum("size").alias("w"), F.min(F.struct("d3", "d1", "d2")).alias("m"))
    points = points.select("g", "text_crc32", "d0", F.col("m.d1").alias("d1"), F.col("m.d2").alias("d2"), F.col("m.d3").alias("d3"), "w", F.expr("shiftrightunsigned(xxhash64(g, text_crc32, d0), 24)").alias("t"))
    return rows, settle(points)


def _cut_places(points: DataFrame, spans: dict[int, tuple[int, int, int]], aims: dict[int, float], column, bins: int, close: float) -> dict[int, tuple[int, float, int]]:
    """For each node the value at which its weight from below crosses the aim.

    ``spans``: node to low, high.  Gives node to (value, weight below it, whether the
    value itself holds too much to be cut beside).
    """
    spark, found = points.sparkSession, {}
    before = dict.fromkeys(spans, 0.0)
    while spans:
        table = spark.createDataFrame([(n, lo, hi, max(1, -(-(hi - lo + 1) // bins))) for n, (lo, hi) in spans.items()], "node long, lo long, hi long, step long")
        inside = points.join(F.broadcast(table), "node").withColumn("c", column).where("c >= lo and c <= hi")
        got: dict[int, list] = {}
        for r in inside.groupBy("node", F.floor((F.col("c") - F.col("lo")) / F.col("step")).alias("bin")).agg(F.sum("w").alias("w")).collect():
            got.setdefault(r.node, []).append((r.bin, r.w))
        following = {}
        for node, (lo, hi) in spans.items():
            step, aim, below = max(1, -(-(hi - lo + 1) // bins)), aims[node], before[node]
            for b, w in sorted(got.get(node, [])):
                if below + w > aim or (b, w) == max(got[node]):
                    a = lo + b * step
                    if step == 1 or w <= close * max(aim, 1):
                        # Of the two edges of the last bin, the nearer one.
                        high_edge = below + w - aim < aim - below and step > 1
                        found[node] = (a + step, below + w, 0) if high_edge else (a, below, int(step == 1 and w > close * max(aim, 1)))
                    else:
                        following[node], before[node] = (a, min(hi, a + step - 1)), below
                    break
                below += w
        spans = following
    return found


def assign_shards(points: DataFrame, shards: int, bins: int = 2048, close: float = 5e-5) -> DataFrame:
    """``points`` with ``shard``, a leaf of the tree."""
    spark = points.sparkSession
    placed = points.withColumn("node", F.lit(0).cast("long"))
    leaves, todo, fresh = {}, {0: (0, shards)}, 1
    whole = None
    while any(k > 1 for _, k in todo.values()):
        leaves |= {n: x for n, x in todo.items() if x[1] == 1}
        todo = {n: x for n, x in todo.items() if x[1] > 1}
        stats = {r.node: r for r in placed.groupBy("node").agg(F.sum("w").alias("w"), *(f(d).alias(f"{f.__name__}_{d}") for d in _DIMENSIONS for f in (F.min, F.max))).collect() if r.node in todo}
        leaves |= {n: x for n, x in todo.items() if n not in stats}
        todo = {n: x for n, x in todo.items() if n in stats}
        if not todo:
            break
        whole = whole or {d: max(1, stats[0][f"max_{d}"] - stats[0][f"min_{d}"]) for d in _DIMENSIONS}
        wide = {n: max(_DIMENSIONS, key=lambda d: ((stats[n][f"max_{d}"] - stats[n][f"min_{d}"]) / whole[d], d)) for n in todo}
        aims = {n: stats[n].w * (k // 2) / k for n, (_, k) in todo.items()}
        dims = spark.createDataFrame([(n, _DIMENSIONS.index(d)) for n, d in wide.items()], "node long, dim int")
        held = placed.join(F.broadcast(dims), "node", "left")
        value = F.coalesce(*(F.when(F.col("dim") == i, F.col(d)) for i, d in enumerate(_DIMENSIONS)))
        cuts = _cut_places(held, {n: (stats[n][f"min_{wide[n]}"], stats[n][f"max_{wide[n]}"]) for n in todo}, aims, value, bins, close)
        tied = {n: c for n, c in cuts.items() if c[2]}
        ties = {}
        if tied:
            at = spark.createDataFrame([(n, c[0]) for n, c in tied.items()], "node long, v long")
            same = held.join(F.broadcast(at), "node").where(value == F.col("v"))
            ties = _cut_places(same, {n: (0, (1 << 40) - 1) for n in tied}, {n: aims[n] - c[1] for n, c in tied.items()}, F.col("t"), bins, close)
        rows, following = [], {}
        for n, (first, k) in todo.items():
            rows.append((n, cuts[n][0], ties[n][0] if n in ties else 0, fresh, fresh + 1))
            following |= {fresh: (first, k // 2), fresh + 1: (first + k // 2, k - k // 2)}
            fresh += 2
        table = spark.createDataFrame(rows, "node long, v long, h long, left long, right long")
        goes_left = (value < F.col("v")) | ((value == F.col("v")) & (F.col("t") < F.col("h")))
        placed = settle(held.join(F.broadcast(table), "node", "left").withColumn("node", F.coalesce(F.when(goes_left, F.col("left")).otherwise(F.col("right")), F.col("node"))).select(*points.columns, "node"))
        todo = following
    leaves |= todo
    names = spark.createDataFrame([(n, first) for n, (first, _) in leaves.items()], "node long, shard int")
    return placed.join(F.broadcast(names), "node").drop("node")


def shard_by_tree(docs: DataFrame, shards: int = 24) -> DataFrame:
    """Rows ``doc_id, size, text_crc32, law, shard, slot, grown_shard``; the law is ``bytes``."""
    rows, points = points_of(docs)
    placed = assign_shards(points, shards).select("g", "text_crc32", "d0", "shard")
    rows = settle(rows.select("doc_id", "size", "text_crc32", "g", "d0").join(placed, ["g", "text_crc32", "d0"]).select("doc_id", "size", "text_crc32", "shard"))
    # Places in a shard: counts of chunks give each chunk its first slot.
    chunks = max(1, min(4096, -(-rows.count() // 20_000)))
    rows = rows.withColumn("chunk", F.expr(f"cast(pmod(xxhash64(doc_id, text_crc32), {chunks}) as int)"))
    begin = rows.groupBy("shard", "chunk").agg(F.count("*").alias("n"))
    begin = begin.select("shard", "chunk", (F.sum("n").over(Window.partitionBy("shard").orderBy("chunk")) - F.col("n")).alias("begin"))
    rows = rows.withColumn("r", F.row_number().over(Window.partitionBy("shard", "chunk").orderBy("doc_id", "text_crc32")))
    out = rows.join(begin, ["shard", "chunk"])
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("begin") + F.col("r") - 1).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
