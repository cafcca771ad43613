"""Sentences and symbol sequences: ``seq_id, words array<string>, mult long``."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .storage import load

START, STOP, UNKNOWN = "<s>", "</s>", "<unk>"


def sentences(docs: DataFrame, text: str = "text", key: str = "doc_id", keep: tuple[str, ...] = ()) -> DataFrame:
    """One row a sentence: split at ``. ! ?`` and line ends, lower-cased runs of letters and digits as words."""
    parts = docs.select(F.col(key).alias("doc"), *keep, F.posexplode(F.split(F.lower(F.col(text)), r"[.!?\n]+")).alias("place", "s"))
    rows = parts.select("doc", "place", *keep, F.regexp_extract_all("s", F.lit(r"[\p{L}\p{N}]+"), F.lit(0)).alias("words"))
    return rows.where(F.size("words") > 0).withColumn("mult", F.lit(1).cast("long"))


def sequences(df: DataFrame, key: list[str], order: list[str], symbol: Column) -> DataFrame:
    """One row a key: its symbols in order.  Ties in ``order`` are broken by the symbol."""
    rows = df.select(*key, F.struct(*order, symbol.alias("symbol")).alias("x")).where(F.col("x.symbol").isNotNull())
    return rows.groupBy(*key).agg(F.sort_array(F.collect_list("x")).alias("x")).select(*key, F.col("x.symbol").alias("words"), F.lit(1).cast("long").alias("mult"))


def dedup_sentences(s: DataFrame) -> DataFrame:
    """Equal sentences as one row whose ``mult`` is their number."""
    return s.groupBy("words").agg(F.sum("mult").alias("mult"))


def split(s: DataFrame, share: float, seed: int = 0) -> tuple[DataFrame, DataFrame]:
    """Training and held-out rows by a portable hash of the words, so that copies fall on one side."""
    place = F.conv(F.substring(F.md5(F.concat(F.array_join("words", " "), F.lit(f":{seed}"))), 1, 8), 16, 10).cast("long") % 1_000_000
    return s.where(place >= int(share * 1_000_000)), s.where(place < int(share * 1_000_000))


def vocab(s: DataFrame, min_count: int = 1, letters: int = 3) -> DataFrame:
    """``word, cnt, wid``: dense ids by falling count, then by word, without a window over all words."""
    counts = s.select(F.explode("words").alias("word"), "mult").groupBy("word").agg(F.sum("mult").alias("cnt")).where(F.col("cnt") >= min_count)
    # Words of one count are ranked in cells of equal beginnings, since most words of a large corpus share the count one.
    counts = counts.withColumn("cell", F.substring("word", 1, letters))
    cells = counts.groupBy("cnt", "cell").agg(F.count("*").alias("n"))
    inner = F.sum("n").over(Window.partitionBy("cnt").orderBy("cell")) - F.col("n")
    by_count = cells.groupBy("cnt").agg(F.sum("n").alias("n")).withColumn("band", F.floor(F.log2("cnt")).cast("int"))
    in_band = F.sum("n").over(Window.partitionBy("band").orderBy(F.desc("cnt"))) - F.col("n")
    bands = by_count.groupBy("band").agg(F.sum("n").alias("n"))
    # At most one band for each bit of a count.
    above = bands.select("band", (F.sum("n").over(Window.orderBy(F.desc("band"))) - F.col("n")).alias("above"))
    outer = by_count.withColumn("in_band", in_band).join(F.broadcast(above), "band").select("cnt", (F.col("in_band") + F.col("above")).alias("outer"))
    begin = cells.withColumn("inner", inner).join(outer, "cnt").select("cnt", "cell", (F.col("inner") + F.col("outer")).alias("begin"))
    rank = F.row_number().over(Window.partitionBy("cnt", "cell").orderBy("word"))
    return counts.withColumn("r", rank).join(begin, ["cnt", "cell"]).select("word", "cnt", (F.col("begin") + F.col("r") - 1).cast("long").alias("wid"))


def encode(s: DataFrame, words: DataFrame, unknown: int = -1) -> DataFrame:
    """``seq_id, wids, mult``: words as the whole numbers of ``words(word, wid)``, others as ``unknown``; one shuffle by word, one by row."""
    flat = s.select("seq_id", "mult", F.posexplode("words").alias("i", "word")).join(words.select("word", "wid"), "word", "left")
    flat = flat.select("seq_id", "mult", F.struct("i", F.coalesce("wid", F.lit(unknown)).alias("w")).alias("x"))
    return flat.groupBy("seq_id", "mult").agg(F.sort_array(F.collect_list("x")).alias("x")).select("seq_id", F.col("x.w").alias("wids"), "mult")


def replace_rare(s: DataFrame, words: DataFrame) -> DataFrame:
    """Words outside ``words(word)`` become the unknown symbol."""
    keyed = s.withColumn("__row", F.monotonically_increasing_id())
    flat = keyed.select("__row", "mult", F.posexplode("words").alias("i", "word")).join(words.select("word", F.lit(1).alias("known")), "word", "left")
    flat = flat.select("__row", "mult", F.struct("i", F.when(F.col("known") == 1, F.col("word")).otherwise(UNKNOWN).alias("w")).alias("x"))
    return flat.groupBy("__row", "mult").agg(F.sort_array(F.collect_list("x")).alias("x")).select(F.col("x.w").alias("words"), "mult")


# -- the given tables as corpora


def documents(spark: SparkSession, sf_dir: str, lang: str | None = None) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    return sentences(docs.where(F.col("lang") == lang) if lang else docs)


def lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Return flag and line status along an order.  Line numbers repeat, so all columns order the lines."""
    order = ["l_linenumber", "l_shipdate", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax"]
    return sequences(load(spark, sf_dir, "lineitem"), ["l_orderkey"], order, F.concat("l_returnflag", "l_linestatus"))


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sequences(load(spark, sf_dir, "events"), ["user_id"], ["ts", "event_id"], F.col("event_type"))


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    symbol = F.replace(F.concat("o_orderpriority", "o_orderstatus"), F.lit(" "), F.lit("_"))
    return sequences(load(spark, sf_dir, "orders"), ["o_custkey"], ["o_orderdate", "o_orderkey"], symbol)


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    names = load(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), F.replace("p_name", F.lit(" "), F.lit("_")).alias("name"))
    order = ["l_linenumber", "l_shipdate", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax"]
    return sequences(load(spark, sf_dir, "lineitem").join(names, "l_partkey"), ["l_orderkey"], order, F.col("name"))


def roles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turns of a conversation: the word is the power of two below the turn's length, the tag its role."""
    turns = load(spark, sf_dir, "conversations").where("text is not null and role is not null")
    word = F.concat(F.lit("b"), F.floor(F.log2(F.greatest(F.char_length("text"), F.lit(1)))).cast("string"))
    rows = turns.select("conv_id", F.struct("turn", word.alias("w"), F.col("role").alias("t")).alias("x"))
    rows = rows.groupBy("conv_id").agg(F.sort_array(F.collect_list("x")).alias("x"))
    return rows.select("conv_id", F.col("x.w").alias("words"), F.col("x.t").alias("tags"), F.lit(1).cast("long").alias("mult"))


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sentences of web pages, tags removed."""
    html = load(spark, sf_dir, "pages").select("page_id", F.regexp_replace("html", "<[^>]*>", "\n").alias("text"))
    return sentences(html, key="page_id")


CORPORA = {"documents": documents, "lineitem": lineitem, "events": events, "orders": orders, "parts": parts, "pages": pages}
