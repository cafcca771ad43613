"""Experiment workloads on the given tables: corpora, gold tags, planted truth, comparisons."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import distributed, measures, parted, replicated, sentence_em
from ..operators.hmm import Hmm, init_hmm, tag_dictionary
from ..operators.lm import LanguageModel, estimate_backoff
from ..operators.ngrams import count_ngrams, prune_by_count
from ..sources import corpus
from ..sources.storage import discard, load, settle

#: Cutoffs that go with corpora of growing size.
CUTOFFS = {"sf0.001": 3, "sf0.01": 10, "sf0.1": 20}


def language_model(s: DataFrame, order: int = 5, cutoff: int = 3, estimator: str = "residual") -> LanguageModel:
    g = settle(prune_by_count(count_ngrams(s, order), cutoff))
    lm = estimate_backoff(g, estimator, order)
    lm = LanguageModel(settle(lm.states), settle(lm.arcs), settle(lm.phi), order, settle(lm.visits) if lm.visits is not None else None)
    discard(g)
    return lm


def top_rows(df: DataFrame, keys: list[str], order: list, most: int, parts: int = 64) -> DataFrame:
    """The first ``most`` rows of each group with their rank ``r``, in two steps: a group's hash parts first, then their winners, so no task sorts a whole group."""
    part = F.expr(f"pmod(xxhash64({', '.join(c for c in df.columns if c not in keys)}), {parts})")
    few = df.withColumn("__part", part).withColumn("r", F.row_number().over(Window.partitionBy(*keys, "__part").orderBy(*order))).where(F.col("r") <= most)
    return few.drop("__part").withColumn("r", F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).where(F.col("r") <= most)


def gold_text(spark: SparkSession, sf_dir: str, function_words: int = 50) -> DataFrame:
    """``doc, place, pos, word, tag``: seventeen classes by language, frequency, capitals, length and digits."""
    docs = load(spark, sf_dir, "documents").where("lang is not null")
    raw = docs.select(F.col("doc_id").alias("doc"), "lang", F.posexplode(F.split("text", r"[.!?\n]+")).alias("place", "s"))
    tok = raw.select("doc", "place", "lang", F.posexplode(F.regexp_extract_all("s", F.lit(r"[\p{L}\p{N}]+"), F.lit(0))).alias("pos", "raw"))
    tok = tok.withColumn("word", F.lower("raw"))
    counts = tok.groupBy("lang", "word").agg(F.count("*").alias("c"))
    top = top_rows(counts, ["lang"], [F.desc("c"), F.col("word")], function_words).select("lang", "word", F.lit(1).alias("fn"))
    # Languages times function_words rows.
    tok = tok.join(F.broadcast(top), ["lang", "word"], "left")
    kind = F.when(F.col("raw").rlike(r"\p{N}"), "num").when(F.col("fn") == 1, F.concat("lang", F.lit("_fn"))).when(F.col("raw").rlike(r"^\p{Lu}"), F.concat("lang", F.lit("_cap"))).when(F.char_length("raw") <= 4, F.concat("lang", F.lit("_short"))).otherwise(F.concat("lang", F.lit("_long")))
    return tok.select("doc", "place", "pos", "word", kind.alias("tag"))


def tagged_sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``seq_id, words, tags, mult``: the sentences of the gold text, written once."""
    rows = gold_text(spark, sf_dir).groupBy("doc", "place").agg(F.sort_array(F.collect_list(F.struct("pos", "word", "tag"))).alias("x"))
    return settle(rows.select(F.monotonically_increasing_id().alias("seq_id"), F.col("x.word").alias("words"), F.col("x.tag").alias("tags"), F.lit(1).cast("long").alias("mult")))


def train_text(spark: SparkSession, sf_dir: str, cutoff: int, order: int = 5, iters: int = 5, prior: float = 0.1, score: bool = True, copies: int = 1) -> list[dict]:
    """Both trainings on all tagged text, from one start: held-out likelihood and tag accuracy after each iteration, and its seconds.

    A tenth of the kinds of sentences is held out; n-grams, dictionary and vocabulary come from the
    other side alone.  Words of the held-out side that training lacks are one unknown symbol,
    which every tag may emit with the prior's mass.  ``copies`` repeats the training side, as a larger corpus of
    the same kinds would.
    """
    tagged = tagged_sentences(spark, sf_dir)
    train, held = corpus.split(tagged, 0.1)
    train, held = settle(train.withColumn("copy", F.explode(F.expr(f"sequence(1, {copies})"))).drop("copy") if copies > 1 else train), settle(held)
    discard(tagged)
    pairs = lambda s: s.select("seq_id", F.posexplode(F.arrays_zip("words", "tags")).alias("pos", "x")).select("seq_id", "pos", F.col("x.words").alias("word"), F.col("x.tags").alias("tag"))
    sizes = train.agg(F.count("*").alias("n"), F.sum(F.size("words")).alias("words")).first()
    tags = sorted(r.tag for r in pairs(train).select("tag").distinct().collect())
    dictionary = settle(tag_dictionary(pairs(train), 5 * copies))
    lm = language_model(train, order, cutoff * copies)
    ngrams = lm.arcs.count()
    # The unknown symbol comes last and may be any tag.
    start = parted.init_model(lm.arcs.where(F.col("word") != corpus.STOP), tags, dictionary)
    if score:
        read = parted.pack_sentences(held, start)
        marked = pairs(held).join(dictionary.select("word", F.size("tags").alias("kinds")), "word", "left").withColumn("open", F.coalesce(F.col("kinds") > 1, F.lit(True)))
        marked = marked.groupBy("seq_id").agg(F.sort_array(F.collect_list(F.struct("pos", "tag", "open"))).alias("x"))
        gold = settle(marked.select("seq_id", F.col("x.tag").alias("tag"), F.col("x.open").alias("open")))
    log: list[dict] = []

    def note(method: str, i: int, model: parted.Model) -> None:
        row = {"method": method, "iteration": i}
        if score:
            got = parted.read(read, model)
            both = gold.join(got, "seq_id").select("loglik", F.arrays_zip("tag", "open", F.col("tags").alias("got")).alias("x"))
            number = lambda right: F.sum(F.size(F.filter("x", right)))
            hit = both.agg(F.sum("loglik").alias("loglik"), number(lambda x: x.got == x.tag).alias("correct"), F.sum(F.size("x")).alias("total"), number(lambda x: x.open & (x.got == x.tag)).alias("open_correct"), number(lambda x: x.open).alias("open_total")).first()
            row |= {"words": hit.total, "per_word": hit.loglik / hit.total if hit.total else float("nan")} | hit.asDict()
            discard(got)
        log.append(row)

    packed = parted.pack_sentences(train, start)
    discard(train, held, dictionary)
    _, em = parted.sentence_em(packed, start, iters, prior, each=lambda i, model: note("sentences", i, model))
    discard(packed.rows, packed.needs)
    machine = parted.pack_arcs(lm, start)
    discard(lm.states, lm.arcs, lm.phi, lm.visits)
    _, dist = parted.variational_em(machine, start, sizes.n, iters, prior, each=lambda i, model: note("distribution", i, model))
    for row, made in zip(log, [*em, *dist], strict=True):
        row |= {"seconds": made["seconds"], "train_words": sizes.words, "ngrams": ngrams}
    return log


def role_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = corpus.roles(spark, sf_dir).select(F.col("conv_id").alias("seq_id"), F.posexplode(F.arrays_zip("words", "tags")).alias("pos", "x"))
    return r.select("seq_id", "pos", F.col("x.words").alias("word"), F.col("x.tags").alias("tag"))


def planted(spark: SparkSession, sf_dir: str, length: int = 8) -> DataFrame:
    """``seq_id, words, tags, mult`` sampled from a known two-tag model by a portable integer hash of order key and place.

    Tag A stays with 3/4, tag B with 2/3; A emits w0 mostly and B w2 mostly.
    """
    keys = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("seq_id"))
    u = lambda salt: f"pmod((seq_id * 48271 + (i * 7 + {salt}) * 16807) * 69621, 2147483647) / 2147483647D"
    keys = keys.withColumn("d", F.expr(f"transform(sequence(0, {length - 1}), i -> named_struct('t', {u(1)}, 'e', {u(2)}))"))
    tags = "aggregate(d, cast(array() as array<string>), (a, x) -> array_append(a, case when size(a) = 0 then if(x.t < 0.5, 'A', 'B') when element_at(a, -1) = 'A' then if(x.t < 0.75, 'A', 'B') else if(x.t < 0.6667, 'B', 'A') end))"
    rows = keys.withColumn("tags", F.expr(tags))
    words = F.expr("zip_with(tags, d, (t, x) -> case when t = 'A' then case when x.e < 0.7 then 'w0' when x.e < 0.9 then 'w1' else 'w2' end else case when x.e < 0.1 then 'w0' when x.e < 0.3 then 'w1' else 'w2' end end)")
    return rows.select("seq_id", words.alias("words"), "tags", F.lit(1).cast("long").alias("mult"))


def start_model(words: list[str], tags: list[str], dictionary: DataFrame | None = None, seed: int = 0) -> Hmm:
    table = {r.word: list(r.tags) for r in dictionary.collect()} if dictionary is not None else None
    return init_hmm(words, tags, table, seed=seed)


def compare(spark: SparkSession, s: DataFrame, tags: list[str], order: int = 5, cutoff: int = 3, iters: int = 5, dictionary: DataFrame | None = None, seed: int = 0, unknown: bool = False) -> dict:
    """Ordinary EM on the sentences against training on their n-gram distribution, from one start, both on stored tables.

    Returns sizes, the median seconds of an iteration of both, and the two models; with ``unknown`` these have a symbol for words not seen.
    """
    s = settle(s.select("words", "mult"))
    sentences = s.agg(F.sum("mult")).first()[0]
    tokens = s.agg(F.sum(F.size("words") * F.col("mult"))).first()[0]
    g = settle(prune_by_count(count_ngrams(s, order), cutoff))
    r = replicated.replicate(estimate_backoff(g, "residual", order), len(tags))
    hmm = start_model([*r.words, corpus.UNKNOWN] if unknown else r.words, tags, dictionary, seed)
    vem, vlog = replicated.variational_em(r, hmm, sentences, iters)
    em, elog = sentence_em.sentence_em(s, hmm, iters)
    return {"tokens": tokens, "ngrams": g.count(), "vem_seconds": measures.spread(vlog), "em_seconds": measures.spread(elog), "vem": vem, "em": em, "vem_log": vlog, "em_log": elog}


def subset(s: DataFrame, share: float, seed: int = 1) -> DataFrame:
    """A hash sample of sentences, for training within a budget."""
    return s.where(F.expr(f"pmod(xxhash64(array_join(words, ' '), {seed}), 1000000)") < share * 1_000_000)


def isolated_ngrams(g: DataFrame, n: int) -> DataFrame:
    """N-grams of one order as sentences of their own, weighed by count: what stitching improves on."""
    body = F.filter(F.split("gram", " "), lambda w: ~w.isin(corpus.START, corpus.STOP))
    return g.where(F.col("n") == n).select(body.alias("words"), F.col("cnt").alias("mult")).where(F.size("words") > 0)


def roles_dictionary(spark: SparkSession, sf_dir: str, min_count: int = 5) -> DataFrame:
    return tag_dictionary(role_pairs(spark, sf_dir), min_count)


def train_events(spark: SparkSession, sf_dir: str, order: int = 3, cutoff: int = 3, iters: int = 5) -> list[dict]:
    """The shortest whole run: sequences, n-grams, automaton, training on tables."""
    s = corpus.events(spark, sf_dir)
    lm = language_model(s, order, cutoff)
    sentences = lm.visits.where(F.col("hist") == corpus.START).first().visits
    return distributed.variational_em(lm, ["A", "B", "C"], sentences, iters=iters)[3]
