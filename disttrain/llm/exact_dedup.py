"""Exact deduplication by an exchange of Golomb-coded fingerprints.

Blocks of rows send each owner of a fingerprint range their sorted distinct
fingerprints, coded as Golomb-Rice gaps; the owner answers each message with a bitmap
of those that other blocks hold too.  Only the documents so suspected (or repeated
inside their block) have their texts shuffled, where whole normalised texts, byte for
byte, form the groups.

Defined cases: null text counts as empty; of equal texts the row of smallest doc_id stays; rows
without doc_id sort last; of rows that repeat both doc_id and text one stays, and rows that
repeat a doc_id with different texts are judged each by its own text.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .rows import without
from .storage import discard, settle

U64 = np.uint64
_SIGN = U64(1 << 63)


def normalised(text: Column) -> Column:
    """Text with every run of ASCII white space as one space; null as empty."""
    return F.regexp_replace(F.coalesce(text.cast("string"), F.lit("")), r"[\x20\x09-\x0D]+", " ")


def golomb_encode(values: np.ndarray, low: int, high: int) -> bytes:
    """Sorted distinct unsigned integers of [low, high) as Rice-coded gaps: width, unary quotients, remainders."""
    n = len(values)
    if not n:
        return b""
    gaps = np.diff(values, prepend=U64(low))
    width = max(0, int(math.log2(max(1.0, (high - low) / n))))
    quotients = (gaps >> U64(width)).astype(np.int64)
    ends = np.cumsum(quotients + 1) - 1
    unary = np.zeros(int(ends[-1]) + 1, np.uint8)
    unary[ends] = 1
    rest = (gaps[:, None] >> np.arange(width, dtype=U64)[None, :]) & U64(1)
    return bytes([width]) + len(unary).to_bytes(8, "little") + np.packbits(unary).tobytes() + np.packbits(rest.astype(np.uint8).ravel()).tobytes()


def golomb_decode(blob: bytes, n: int, low: int) -> np.ndarray:
    """The ``n`` integers that ``golomb_encode`` coded."""
    if not n:
        return np.zeros(0, U64)
    width, bits = blob[0], int.from_bytes(blob[1:9], "little")
    raw = np.frombuffer(blob, np.uint8)[9:]
    cut = -(-bits // 8)
    ends = np.flatnonzero(np.unpackbits(raw[:cut])[:bits])
    gaps = np.diff(ends, prepend=-1).astype(U64) - U64(1)
    gaps <<= U64(width)
    if width:
        rest = np.unpackbits(raw[cut:])[: n * width].reshape(n, width).astype(U64)
        gaps += (rest << np.arange(width, dtype=U64)[None, :]).sum(axis=1, dtype=U64)
    return np.cumsum(gaps, dtype=U64) + U64(low)


def owner_range(owner: int, owners: int) -> tuple[int, int]:
    """The fingerprints, as unsigned integers, that an owner has."""
    return (owner << 64) // owners, ((owner + 1) << 64) // owners


def _distinct(fp: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    return np.unique(fp.view(U64) ^ _SIGN, return_inverse=True, return_counts=True)


def _cuts(values: np.ndarray, owners: int) -> np.ndarray:
    bounds = np.array([owner_range(o, owners)[0] for o in range(owners)], U64)
    return np.append(np.searchsorted(values, bounds), len(values))


class FingerprintExchange:
    """The three functions of the exchange, for a number of owners."""

    def __init__(self, owners: int):
        self.owners = owners

    def send(self, table: pa.Table) -> pa.Table:
        values, _, _ = _distinct(table.column("fp").to_numpy())
        cuts, rows = _cuts(values, self.owners), []
        for o in range(self.owners):
            part = values[cuts[o] : cuts[o + 1]]
            if len(part):
                rows.append({"block": table.column("block")[0].as_py(), "owner": o, "n": len(part), "coded": golomb_encode(part, *owner_range(o, self.owners))})
        return pa.Table.from_pylist(rows, pa.schema([("block", pa.int64()), ("owner", pa.int64()), ("n", pa.int64()), ("coded", pa.binary())]))

    def answer(self, table: pa.Table) -> pa.Table:
        owner, n = table.column("owner")[0].as_py(), table.column("n").to_pylist()
        low = owner_range(owner, self.owners)[0]
        values = np.concatenate([golomb_decode(c.as_py(), k, low) for c, k in zip(table.column("coded"), n, strict=True)])
        _, inverse, counts = np.unique(values, return_inverse=True, return_counts=True)
        twice, cuts = counts[inverse] > 1, np.cumsum([0, *n])
        maps = [np.packbits(twice[a:b]).tobytes() for a, b in zip(cuts, cuts[1:], strict=False)]
        return pa.table({"block": table.column("block"), "owner": table.column("owner"), "n": table.column("n"), "bitmap": pa.chunked_array([pa.array(maps, pa.binary())])})

    def suspects(self, rows: pa.Table, answers: pa.Table) -> pa.Table:
        if not rows.num_rows:
            return pa.table({"suspect": pa.array([], pa.int64())})
        values, inverse, counts = _distinct(rows.column("fp").to_numpy())
        order = np.argsort(answers.column("owner").to_numpy())
        n, maps = answers.column("n").to_numpy(), answers.column("bitmap")
        elsewhere = np.concatenate([np.unpackbits(np.frombuffer(maps[int(i)].as_py(), np.uint8))[: n[i]] for i in order]).astype(bool)
        assert len(elsewhere) == len(values)
        return pa.table({"suspect": rows.column("doc_id").filter(pa.array((elsewhere | (counts > 1))[inverse]))})


def _parts(rows: int, most: int, least: int = 4096, few: int = 128) -> int:
    return max(1, min(-(-rows // least), max(few, -(-rows // most))))


def _row_hash(text: Column) -> Column:
    return F.xxhash64(F.coalesce(text.cast("string"), F.lit("")))


def _judged(docs: DataFrame) -> DataFrame:
    """``doc_id, h, sha, times, keep_id, group_size, stays``, one row for each pair of doc_id and text as it is written; settled."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    norm = normalised(F.col("text"))
    prints = settle(docs.select("doc_id", _row_hash(F.col("text")).alias("h"), norm.alias("norm")).select("doc_id", "h", F.xxhash64("norm").alias("fp"), F.unhex(F.sha2("norm", 256)).alias("sha")))
    rows = prints.count()
    blocks, exchange = _parts(rows, 1 << 21), FingerprintExchange(_parts(rows, 1 << 22))
    # Rows without doc_id are dealt by their text.
    sent = prints.select("doc_id", "fp", F.expr(f"pmod(xxhash64(coalesce(doc_id, fp), 'block'), {blocks})").alias("block"))
    messages = sent.groupBy("block").applyInArrow(lambda t: exchange.send(t), "block long, owner long, n long, coded binary")
    answers = messages.groupBy("owner").applyInArrow(lambda t: exchange.answer(t), "block long, owner long, n long, bitmap binary")
    found = sent.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(lambda a, b: exchange.suspects(a, b), "suspect long")
    found = settle(found.distinct())
    # Only suspects' texts are normalised again.
    whole = docs.join(found, docs["doc_id"].eqNullSafe(found["suspect"]), "left_semi").select("doc_id", norm.alias("norm"))
    # Map-side partial sums fold copies before the shuffle; the key is the text itself.
    groups = whole.groupBy("norm").agg(F.min("doc_id").alias("keep_id"), F.count("*").alias("group_size")).where("group_size > 1")
    groups = settle(groups.select(F.unhex(F.sha2("norm", 256)).alias("sha"), "keep_id", "group_size"))
    each = settle(prints.groupBy("doc_id", "sha", "h").agg(F.count("*").alias("times")))
    # A doc_id that has one text in several spellings: one of them stands for it.
    faces = each.groupBy("doc_id", "sha").agg(F.min("h").alias("face"), F.count("*").alias("kinds")).where("kinds > 1").select(F.col("doc_id").alias("__doc"), F.col("sha").alias("__sha"), "face")
    keep = F.coalesce("keep_id", "doc_id")
    out = each.join(groups, "sha", "left").join(faces, F.col("doc_id").eqNullSafe(F.col("__doc")) & (F.col("sha") == F.col("__sha")), "left")
    stays = keep.eqNullSafe(F.col("doc_id")) & F.coalesce(F.col("face") == F.col("h"), F.lit(True))
    out = settle(out.select("doc_id", "h", "sha", "times", keep.alias("keep_id"), F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"), stays.alias("stays")))
    discard(prints, found, groups, each)
    return out


def deduplicate(docs: DataFrame) -> DataFrame:
    """Rows ``doc_id, keep_id, group_size, kept, text_sha256``, one for each row of ``docs``."""
    each = _judged(docs).withColumn("nth", F.explode(F.expr("sequence(1, cast(times as int))")))
    return each.select("doc_id", "keep_id", "group_size", (F.col("stays") & (F.col("nth") == 1)).alias("kept"), F.lower(F.hex("sha")).alias("text_sha256"))


def drop_copies(docs: DataFrame) -> DataFrame:
    """``docs`` with one row of each text, that of smallest doc_id; same columns."""
    # Written by itself, so that its own size decides how it is joined.
    judged = settle(_judged(docs).where("not stays or times > 1").select("doc_id", "h", "stays"))
    return without(docs, _row_hash(F.col("text")), judged.where("not stays"), judged.where("stays"))
