"""One-permutation MinHash fingerprints with optimal densification, in SQL functions only.

A text's word shingles are hashed once; the top bits of a hash name its bin, and each bin
keeps its least hash.  An empty bin takes the value of the first non-empty bin on its own
random walk (two-universal hashes of bin and step), so that two texts draw alike.  Eight low
bits of each bin are packed into hexadecimal text; the share of equal bins is corrected
for bits that agree by chance.

Defined cases: null counts as empty; a text without words has the fingerprint of its
code alone, like only other such texts; fewer words than a shingle form one shingle.  Of rows
that repeat a doc_id, the one of smallest text hash is what a document before it borrows from and
is compared with; each has a row of its own, and rows equal in doc_id and text have equal rows.
A row without doc_id has no next document.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .storage import settle

BINS, BITS, WORDS, STEPS = 256, 8, 5, 24
_PER_LONG = 64 // BITS


def _bins(text: str) -> list[tuple[str, str]]:
    """Named SQL steps from a text column to its packed longs."""
    run = ", ".join(f"get(wh, i + {j})" for j in range(WORDS))
    walk = ", ".join(f"get(slots, cast(xxhash64(b, {t}) & {BINS - 1} as int))" for t in range(STEPS))
    shift = 64 - (BINS - 1).bit_length()
    return [
        ("wh", rf"transform(filter(split(lower({text}), '[\\x20\\x09-\\x0D]+'), w -> w <> ''), w -> xxhash64(w))"),
        ("sh", f"case when size(wh) >= {WORDS} then transform(sequence(0, size(wh) - {WORDS}), i -> xxhash64({run})) when size(wh) > 0 then array(xxhash64(array_join(transform(wh, x -> cast(x as string)), ' '))) else cast(array() as array<bigint>) end"),
        ("st", "sort_array(sh)"),
        # The least hash of each bin that has one, by bin.
        ("low", f"filter(st, (x, i) -> i = 0 or shiftrightunsigned(x, {shift}) <> shiftrightunsigned(get(st, i - 1), {shift}))"),
        # One-element arrays bind what a lambda reads, so that it is evaluated once a text.
        ("slots", f"transform(array(transform(low, x -> shiftrightunsigned(x, {shift}))), at -> transform(sequence(0, {BINS - 1}), b -> get(low, array_position(at, cast(b as bigint)) - 1)))[0]"),
        ("bins", f"case when size(low) = 0 then array_repeat(-1L, {BINS}) else transform(slots, (v, b) -> coalesce(v, {walk}, array_min(transform(low, x -> named_struct('r', xxhash64(b, shiftrightunsigned(x, {shift})), 'v', x))).v)) end"),
        ("packed", f"transform(array(bins), full -> transform(sequence(0, {BINS // _PER_LONG - 1}), k -> aggregate(slice(full, k * {_PER_LONG} + 1, {_PER_LONG}), 0L, (acc, x) -> shiftleft(acc, {BITS}) | (x & {(1 << BITS) - 1}))))[0]"),
    ]


def packed(df: DataFrame, text: str, name: str) -> DataFrame:
    """``df`` with ``name``, the fingerprint of ``text`` as an array of longs.

    Each step is a column of its own, so that no expression is evaluated twice; a
    leading long of 1 marks a text without words.
    """
    keep = list(df.columns)
    for step, sql in _bins(text):
        df = df.select(*keep, *([] if step == "wh" else [c for c in df.columns if c not in keep]), F.expr(sql).alias(step))
    return df.select(*keep, F.expr("concat(array(if(size(sh) = 0, 1L, 0L)), packed)").alias(name))


def as_text(fingerprint: Column) -> Column:
    """Packed longs as fixed-width hexadecimal text."""
    return F.array_join(F.transform(fingerprint, lambda x: F.lpad(F.lower(F.hex(x)), 16, "0")), "")


def likeness(a: Column, b: Column) -> Column:
    """Estimated Jaccard likeness of two fingerprints, corrected for chance agreement, from 0 to 1."""
    lowest = sum(1 << (BITS * i) for i in range(_PER_LONG))

    def unequal(x: Column, y: Column) -> Column:
        d = x.bitwiseXOR(y)
        for s in (1, 2, 4):
            d = d.bitwiseOR(F.shiftrightunsigned(d, s))
        return F.bit_count(d.bitwiseAND(F.lit(lowest)))

    apart = F.aggregate(F.zip_with(F.slice(a, 2, BINS // _PER_LONG), F.slice(b, 2, BINS // _PER_LONG), unequal), F.lit(0), lambda s, x: s + x)
    chance = 2.0**-BITS
    corrected = F.greatest(F.lit(0.0), ((1 - apart / BINS) - chance) / (1 - chance))
    return F.when(a[0].bitwiseXOR(b[0]) == 1, F.lit(0.0)).otherwise(corrected)


def next_ids(keys: DataFrame) -> DataFrame:
    """``doc_id, next_id`` of the distinct ``keys(doc_id)``: the following doc_id in ascending order, the first after the last.

    Ids are cut into ranges; a window runs in each range, and ranges are linked by their first ids.
    """
    ids = settle(keys.select("doc_id").repartitionByRange("doc_id").select("doc_id", F.spark_partition_id().alias("range")))
    edges = ids.groupBy("range").agg(F.min("doc_id").alias("first"))
    around = Window.orderBy("range").rowsBetween(1, 1)
    whole = Window.orderBy("range").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    edges = edges.select("range", F.coalesce(F.min("first").over(around), F.min("first").over(whole)).alias("follow"))
    own = ids.withColumn("n", F.lead("doc_id").over(Window.partitionBy("range").orderBy("doc_id")))
    return own.join(edges, "range").select("doc_id", F.coalesce("n", "follow").alias("next_id"))


def with_edits(docs: DataFrame) -> DataFrame:
    """``doc_id, h, times, n_chars, text, edited, next_id, next_h``: the last quarter of each text replaced by the next one's beginning.

    One row for each pair of doc_id and text, which ``times`` rows have.
    """
    # A bare column where no cast is due: an alias would keep the two joins from sharing one exchange.
    key = "doc_id" if dict(docs.dtypes)["doc_id"] == "bigint" else F.col("doc_id").cast("long").alias("doc_id")
    every = docs.select(key, F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    narrow = settle(every.where("doc_id is not null").select("doc_id", F.xxhash64("text").alias("h"), F.char_length("text").alias("n")))
    pairs = settle(narrow.groupBy("doc_id", "h").agg(F.first("n").alias("n"), F.count("*").alias("times")))
    face = settle(pairs.groupBy("doc_id").agg(F.min("h").alias("face"), F.count("*").alias("kinds"), F.max("times").alias("times")))
    # Rows that repeat are folded, and told apart by their text, where there are any; else doc_id alone names a row.
    alike = face.agg(F.max("times"), F.max("kinds")).first()
    if (alike[0] or 1) > 1:
        every = settle(every.groupBy("doc_id", "text").agg(F.count("*").alias("__times")))
    base = every.where("doc_id is not null").select("doc_id", "text")
    follow = settle(next_ids(face)).join(face.select(F.col("doc_id").alias("next_id"), F.col("face").alias("next_h")), "next_id")
    asked = settle(pairs.join(follow, "doc_id").select(F.col("next_id").alias("giver"), F.col("next_h").alias("giver_h"), F.col("doc_id").alias("asker"), F.col("h").alias("asker_h"), "times", F.floor(F.col("n") / 4).cast("int").alias("q")))

    def named(other: DataFrame, who: str) -> Column:
        same = base["doc_id"] == other[who]
        return same & (F.xxhash64(base["text"]) == other[f"{who}_h"]) if (alike[1] or 1) > 1 else same

    # Both joins deal the same rows by the same key, so the texts are shuffled once.
    given = base.join(asked, named(asked, "giver")).select("asker", "asker_h", "times", F.expr("substring(text, 1, q)").alias("start"), F.col("giver").alias("next_id"), F.col("giver_h").alias("next_h"))
    rows = base.join(given, named(given, "asker")).select("doc_id", F.col("asker_h").alias("h"), "times", "text", "start", "next_id", "next_h")
    once = F.col("__times") if "__times" in every.columns else F.lit(1).cast("long")
    alone = every.where("doc_id is null").select("doc_id", F.xxhash64("text").alias("h"), once.alias("times"), "text", F.lit("").alias("start"), F.lit(None).cast("long").alias("next_id"), F.lit(None).cast("long").alias("next_h"))
    rows = rows.unionByName(alone)
    edited = F.concat(F.expr("substring(text, 1, char_length(text) - cast(floor(char_length(text) / 4) as int))"), "start")
    return rows.select("doc_id", "h", "times", F.char_length("text").cast("long").alias("n_chars"), "text", edited.alias("edited"), "next_id", "next_h")


def fingerprint_documents(docs: DataFrame) -> DataFrame:
    """Rows ``doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next``, one for each row of ``docs``."""
    keys = ["doc_id", "h", "times", "n_chars", "next_id", "next_h"]
    rows = with_edits(docs).select(*keys, "text", "edited", F.sha2("edited", 256).alias("edited_sha256"))
    rows = packed(rows, "text", "fp")
    rows = packed(rows.drop("text"), "edited", "efp")
    rows = settle(rows.select(*keys, "edited_sha256", "fp", "efp"))
    following = rows.where("doc_id is not null").select(F.col("doc_id").alias("__next"), F.col("h").alias("__next_h"), F.col("fp").alias("nfp"))
    out = rows.join(following, (rows["next_id"] == following["__next"]) & (rows["next_h"] == following["__next_h"]), "left")
    out = out.withColumn("__nth", F.explode(F.expr("sequence(1, cast(times as int))")))
    return out.select("doc_id", "n_chars", "edited_sha256", as_text(F.col("fp")).alias("fingerprint"), as_text(F.col("efp")).alias("edited_fingerprint"), likeness(F.col("fp"), F.col("efp")).alias("near_edited"), likeness(F.col("fp"), F.coalesce("nfp", "fp")).alias("near_next"))
