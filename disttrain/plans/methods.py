"""Named queries of variants, baselines and measures beside the headline registry, and their SQL."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import automaton, compact, decode, distributed, families, measures, ngrams, relational, replicated, semiring, sentence_em, spectral
from ..operators.hmm import Hmm, collapse_tags, hmm_arcs, init_hmm, tagged_counts
from ..operators.lm import LanguageModel, estimate_backoff
from ..sources import corpus
from ..sources.storage import load, settle, shared_dir
from ..streaming import bigrams
from . import sql, workloads

Query = Callable[[SparkSession, str], DataFrame]
_TAGS = ["A", "B", "C"]
#: A fixed two-tag model; the last row begins, the last column ends.
_TRANS = np.array([[0.7, 0.2, 0.1], [0.3, 0.6, 0.1], [0.6, 0.4, 0.0]])


def _lm(spark, d, name: str = "events", order: int = 3, cutoff: int = 3, estimator: str = "residual"):
    return workloads.language_model(corpus.CORPORA[name](spark, d), order, cutoff, estimator)


def _ids(s: DataFrame, key: str) -> DataFrame:
    return s.select(F.col(key).cast("long").alias("seq_id"), "words", "mult")


def _sentences(lm) -> float:
    return float(lm.visits.where(F.col("hist") == corpus.START).first().visits)


# -- corpora and n-grams


def _merged_sentences(spark, d):
    return corpus.dedup_sentences(corpus.documents(spark, d)).select(F.array_join("words", " ").alias("sentence"), "mult")


def _split_sizes(spark, d):
    train, held = corpus.split(corpus.documents(spark, d), 0.1)
    side = lambda s, name: s.agg(F.lit(name).alias("side"), F.count("*").alias("sentences"), F.countDistinct("words").alias("kinds"))
    return side(train, "train").unionByName(side(held, "held_out"))


def _compression_by_order(order: int) -> Query:
    def run(spark, d):
        g = ngrams.prune_by_count(ngrams.count_ngrams(corpus.documents(spark, d), order), 10)
        return g.groupBy("n").agg(F.count("*").alias("ngrams"), F.sum("cnt").alias("occurrences"))

    return run


def _saved_table(spark, d):
    """Training from a stored n-gram table alone, the corpus being out of reach."""
    path = f"{shared_dir(spark)}/saved-ngrams-{spark.sparkContext.applicationId}"
    ngrams.save_ngrams(ngrams.prune_by_count(ngrams.count_ngrams(corpus.events(spark, d), 3), 3), path)
    lm = estimate_backoff(ngrams.from_ngram_table(spark, path), "residual", 3)
    return lm.visits.select("hist", F.col("visits").cast("long").alias("visits"))


def _isolated(spark, d):
    g = ngrams.count_ngrams(corpus.events(spark, d), 3)
    return workloads.isolated_ngrams(g, 3).groupBy(F.array_join("words", " ").alias("sentence")).agg(F.sum("mult").alias("mult"))


def _collapsed(spark, d):
    gold = workloads.gold_text(spark, d)
    kinds = {f"{lang}_{kind}": kind for lang in ("en", "de", "es", "fr") for kind in ("fn", "cap", "short", "long")}
    return collapse_tags(gold, kinds).groupBy("tag").agg(F.count("*").alias("cnt"))


# -- language models and automata


def _strict(spark, d):
    arcs, _ = automaton.strict_failure(_lm(spark, d, "events", 3, 3, "leftover"))
    return arcs.select("hist", "word", F.round("k", 6).alias("k"), "correction")


def _closure(spark, d):
    return automaton.backoff_closure(_lm(spark, d)).select("hist", "anc", F.round("kprod", 6).alias("kprod"))


def _backward(spark, d):
    return automaton.backward_mass(_lm(spark, d, "lineitem"), 64).select("hist", F.round("beta", 4).alias("beta"))


def _warm_sweeps(spark, d):
    """Sweeps to reach full mass from nothing and from the closed solution."""
    lm = _lm(spark, d, "lineitem")
    cold = automaton.forward_mass(lm, tol=1e-6)
    warm = automaton.forward_mass(lm, tol=1e-6, init=automaton.closed_forward_mass(lm))
    return spark.createDataFrame([("cold", cold[1], round(cold[2], 4)), ("warm", warm[1], round(warm[2], 4))], "begin string, sweeps int, mass double")


def _union(spark, d):
    return automaton.union_automaton(_ids(corpus.orders(spark, d), "o_custkey")).select("src", "dst", "word", F.round("k", 9).alias("k"))


def _composed(spark, d):
    """The tagged machine of the bigram automaton: arcs of the word automaton joined with those of a fixed model."""
    lm = _lm(spark, d, "events", 2)
    words = sorted(r.word for r in lm.arcs.where(F.col("word") != corpus.STOP).select("word").distinct().collect())
    model = spark.createDataFrame(hmm_arcs(_fixed(words)), "src int, dst int, word string, tag int, k double")
    arcs = lm.arcs.where("dest is not null").select(F.col("hist").alias("src"), F.col("dest").alias("dst"), "word", "k")
    return automaton.compose(arcs, model).select(F.col("src.x").alias("src_word"), F.col("src.y").alias("src_tag"), "word", "tag", F.round("k", 9).alias("k"))


def _logprob(spark, d):
    s = _ids(corpus.events(spark, d), "user_id")
    out = automaton.sentence_logprob(workloads.language_model(s, 3, 3), s)
    return out.select("seq_id", "words", F.round("logprob", 4).alias("logprob"), "unseen")


def _sampled(spark, d):
    return automaton.sample_sentences(_lm(spark, d, "lineitem"), 1000, seed=7).select("seq_id", F.array_join("words", " ").alias("sentence"))


# -- models on sentences


def _fixed(words: list[str]) -> Hmm:
    v = len(words)
    rising = np.arange(1, v + 1) / (v * (v + 1) / 2)
    return Hmm(words, ["A", "B"], _TRANS, np.stack([rising, rising[::-1]]), np.ones((2, v), bool))


def _event_words(spark, d) -> list[str]:
    return sorted(r[0] for r in load(spark, d, "events").where("event_type is not null").select("event_type").distinct().collect())


def _loglik(spark, d):
    out = sentence_em.loglik(_ids(corpus.events(spark, d), "user_id"), _fixed(_event_words(spark, d)))
    return out.select("seq_id", "words", F.round("loglik", 4).alias("loglik"))


def _em_counts(spark, d):
    hmm = _fixed(_event_words(spark, d))
    _, _, y = sentence_em.e_step(sentence_em.encoded(corpus.events(spark, d), hmm), hmm)
    return spark.createDataFrame([(w, tag, round(float(y[i, j]), 3)) for i, tag in enumerate(hmm.tags) for j, w in enumerate(hmm.words)], "word string, tag string, expected double")


def _roles_start(spark, d):
    pairs = workloads.role_pairs(spark, d)
    names = lambda c: sorted(r[0] for r in pairs.select(c).distinct().collect())
    return workloads.start_model(names("word"), names("tag"), workloads.roles_dictionary(spark, d))


def _em_on(pick) -> Query:
    """Sentence EM on what ``pick`` makes of the events."""

    def run(spark, d):
        log = sentence_em.sentence_em(pick(corpus.events(spark, d)), workloads.start_model(_event_words(spark, d), _TAGS), 5)[1]
        return spark.createDataFrame([(r["iteration"], round(float(r["loglik"]), 4)) for r in log], "iteration int, loglik double")

    return run


def _local(spark, d):
    return decode.local_classifier(corpus.roles(spark, d), 2).select("hist", "word", "tag", F.round("p", 6).alias("p"))


def _one_tagging(spark, d):
    r = corpus.roles(spark, d).where(F.size("words") >= 2)
    cut = F.expr("transform(sequence(1, size(words) - 1), i -> named_struct('gram', array_join(slice(words, i, 2), ' '), 'tags', array_join(slice(tags, i, 2), ' ')))")
    return decode.one_tagging_per_ngram(r.select(F.explode(cut).alias("x")).select("x.*"))


def _spectral(spark, d):
    """Probability of symbol pairs by the spectral model beside their share among all pairs."""
    g = settle(ngrams.count_ngrams(corpus.events(spark, d), 3).where(f"not array_contains(split(gram, ' '), '{corpus.START}') and not array_contains(split(gram, ' '), '{corpus.STOP}')"))
    model = spectral.spectral_hmm(g, 3)
    pairs = g.where("n = 2").select("gram", "cnt").orderBy("gram").collect()
    total = sum(r.cnt for r in pairs)
    return spark.createDataFrame([(r.gram, r.cnt / total, spectral.spectral_prob(model, r.gram.split(" "))) for r in pairs], "gram string, share double, spectral double")


# -- the variational family


def _uniform_flows(spark, d):
    lm = _lm(spark, d)
    tables = distributed.prepare(lm)
    phi = settle(tables.arcs.withColumn("phi", F.array(*[F.lit(1 / 3)] * 3)))
    flows = settle(distributed.tag_flows(tables, phi, 3))
    names = settle(phi.select(F.col("src").alias("sid"), "hist").distinct())
    return lm, flows, names


def _init_flows(spark, d):
    _, flows, names = _uniform_flows(spark, d)
    each = flows.join(names, "sid").select("hist", F.explode(F.sequence(F.lit(0), F.lit(2))).alias("tag"), "a", "b")
    return each.select("hist", "tag", F.round(F.col("a")[F.col("tag")], 6).alias("mass"), F.round(F.col("b")[F.col("tag")], 6).alias("next"))


def _transition_counts(spark, d):
    """Expected transitions a sentence when every arc's tags are even; 3 begins and ends."""
    x = distributed.outer(_uniform_flows(spark, d)[1], 4)
    return spark.createDataFrame([(i, j, round(float(x[i, j]), 5)) for i in range(4) for j in range(4)], "tag_from int, tag_to int, expected double")


def _trained(spark, d, how):
    lm = _lm(spark, d)
    m = compact.collect(lm)
    log = how(m, workloads.start_model(m.words, _TAGS), _sentences(lm))[2]
    return spark.createDataFrame([(r["iteration"], round(float(r["bound"]), 6)) for r in log], "iteration int, bound double")


def _trace(how) -> Query:
    return lambda spark, d: _trained(spark, d, how)


def _gradients(spark, d):
    """Largest distance of each gradient from the one-hop form, after each block's constant is taken off."""
    lm = _lm(spark, d)
    m = compact.collect(lm)
    hmm = workloads.start_model(m.words, _TAGS)
    phi = compact.init_phi(m, hmm)
    flat = lambda g: g - g.mean(axis=1, keepdims=True)
    want = flat(compact.gradient(m, phi, hmm))
    tagged = semiring.tagged_machine(m, phi, hmm)
    found = {how: semiring.gradient(tagged, phi.shape, how) for how in ("semiring", "two_part", "backprop")} | {"implicit": families.implicit_gradient(m, phi, hmm)[0]}
    return spark.createDataFrame([(how, round(float(np.abs(flat(g) - want).max()), 6)) for how, g in found.items()], "method string, distance double")


def _objectives(spark, d, most_symbols: int = 2_000_000):
    """On the union of all conversations: log of the expectation, expectation of the log, and both bounds.

    Equal conversations are one path with their share, which leaves all four values as they
    are; the distinct ones must hold no more than ``most_symbols`` symbols.
    """
    hmm = _roles_start(spark, d)
    s = corpus.roles(spark, d)
    kinds = settle(corpus.dedup_sentences(s))
    size = kinds.agg(F.sum(F.size("words"))).first()[0] or 0
    if size > most_symbols:
        raise ValueError(f"{size} symbols in distinct conversations: the union is built for {most_symbols} at most")
    paths = kinds.orderBy("words").collect()
    m = compact.union_machine([list(r.words) for r in paths], hmm.words, [r.mult for r in paths])
    rows = sentence_em.loglik(_ids(s, "conv_id"), hmm)
    value = {
        "log_of_expectation": semiring.log_expected_likelihood(m, hmm),
        "expectation_of_log": rows.agg(F.avg("loglik")).first()[0],
        "matched_bound": compact.matched_bound(m, compact.e_step_matched(m, hmm), hmm),
        "one_tag_bound": compact.lower_bound(m, compact.e_step_parallel(m, compact.init_phi(m, hmm), hmm), hmm)["bound"],
    }
    value["matched_gap"] = measures.variational_gap(value["expectation_of_log"], value["matched_bound"])
    value["one_tag_gap"] = measures.variational_gap(value["expectation_of_log"], value["one_tag_bound"])
    return spark.createDataFrame([(k, round(float(v), 6)) for k, v in value.items()], "objective string, value double")


def _phi(spark, d, iters: int = 3):
    lm = _lm(spark, d)
    return distributed.variational_em(lm, _TAGS, _sentences(lm), iters=iters)[2]


def _marginals(spark, d):
    return measures.marginal_error(_phi(spark, d, 1)).select(F.round("marginal_error", 9).alias("marginal_error"))


# -- one step from the fixed model, which SQL follows


def _fixed_tables(spark, d, name: str = "events"):
    """Tables of a corpus' automaton, the fixed model's emissions, the arcs tagged by them and their flows."""
    lm = _lm(spark, d, name)
    tables = distributed.prepare(lm)
    hmm = _fixed(sorted(r.word for r in tables.arcs.select("word").distinct().collect()))
    emis = spark.createDataFrame([(w, [float(x) for x in hmm.emis[:, j]]) for j, w in enumerate(hmm.words)], "word string, e array<double>")
    total = F.expr("aggregate(e, 0D, (x, y) -> x + y)")
    phi = settle(tables.arcs.join(emis, "word").select(*tables.arcs.columns, F.transform("e", lambda x: x / total).alias("phi")))
    return lm, hmm, emis, tables, phi, settle(distributed.tag_flows(tables, phi, 2))


def _by_tag(phi: DataFrame, value: F.Column, name: str) -> DataFrame:
    each = phi.select("hist", "word", "mass", F.posexplode("phi").alias("t", "p"))
    return each.select("hist", "word", F.when(F.col("t") == 0, "A").otherwise("B").alias("tag"), F.round(value, 6).alias(name))


def _one_step(spark, d):
    _, _, emis, tables, _, flows = _fixed_tables(spark, d)
    return distributed.update_blocks(tables, flows, emis, _TRANS)


def _step_blocks(spark, d):
    return _by_tag(_one_step(spark, d), F.col("p"), "q")


def _step_bound(spark, d):
    """The bound and its parts before and after one parallel step."""
    _, _, emis, tables, phi, flows = _fixed_tables(spark, d)
    new = settle(distributed.update_blocks(tables, flows, emis, _TRANS))
    rows = []
    for i, (p, f) in enumerate(((phi, flows), (new, settle(distributed.tag_flows(tables, new, 2))))):
        part = distributed.bound_parts(p, f, emis, _TRANS)[0]
        rows.append((i, *(round(float(part[c]), 6) for c in ("bound", "transition", "emission", "entropy"))))
    return spark.createDataFrame(rows, "step int, bound double, transition double, emission double, entropy double")


def _step_counts(spark, d):
    lm, hmm, emis, _, _, _ = _fixed_tables(spark, d)
    n = _sentences(lm)
    phi = distributed.variational_em(lm, hmm.tags, n, iters=1, start=(_TRANS, emis))[2]
    flat = phi.select("word", "mass", F.posexplode("phi").alias("t", "p"))
    return flat.groupBy("word", "t").agg(F.round(n * F.sum(F.col("mass") * F.col("p")), 3).alias("expected"))


def _step_ambiguity(spark, d):
    out = measures.window_ambiguity(_one_step(spark, d))
    return out.select(F.round("entropy", 6).alias("entropy"), F.round("ambiguous", 6).alias("ambiguous"))


def _step_tagger(spark, d):
    return decode.fast_tag(_ids(corpus.events(spark, d), "user_id"), _one_step(spark, d), ["A", "B"], 3)


def _step_gradient(spark, d):
    """Derivatives of the bound at the fixed model, less each block's mean, in arrays."""
    lm, hmm, _, _, _, _ = _fixed_tables(spark, d)
    m = compact.collect(lm)
    phi = compact.init_phi(m, hmm)
    g = compact.gradient(m, phi, hmm)
    g -= g.mean(axis=1, keepdims=True)
    rows = [(m.names[s], m.words[w], tag, round(float(x), 6)) for s, w, row in zip(m.src, m.word, g, strict=True) for tag, x in zip("AB", row, strict=True)]
    return spark.createDataFrame(rows, "hist string, word string, tag string, slope double")


def _expected_value(spark, d):
    """The bound at the fixed model by sweeps of pairs over the tagged machine as a table."""
    lm, hmm, _, _, _, _ = _fixed_tables(spark, d, "lineitem")
    m = compact.collect(lm)
    g = semiring.tagged_machine(m, compact.init_phi(m, hmm), hmm)
    arcs = spark.createDataFrame([(int(s), int(t), float(k), float(v)) for s, t, k, v in zip(g.src, g.dst, g.k, g.v, strict=True)], "src long, dst long, k double, v double")
    return spark.createDataFrame([(round(semiring.expected_value_table(arcs, g.start, g.final, sweeps=200, every=6), 4),)], "bound double")


def _tagger_machine(spark, d):
    """The automaton composed with the fixed model's tagger: the tagged automaton."""
    lm, hmm, _, _, phi, _ = _fixed_tables(spark, d)
    arcs = lm.arcs.where("dest is not null").select(F.col("hist").alias("src"), F.col("dest").alias("dst"), "word", "k")
    q = families.q_machine(phi.join(arcs.select(F.col("src").alias("hist"), F.col("dst").alias("dest"), "word"), ["hist", "word"]), hmm.tags)
    return families.composed_tagger(arcs, q).select("src", "dst", "word", "tag", F.round("k", 9).alias("k"))


def _tagged_marginals(spark, d):
    """Tags summed out of the tagged automaton."""
    phi = _fixed_tables(spark, d)[4]
    return phi.select("hist", "word", F.round(F.col("k") * F.expr("aggregate(phi, 0D, (x, y) -> x + y)"), 6).alias("k"))


def _decoded_fixed(how: str) -> Query:
    return lambda spark, d: sentence_em.tag(_ids(corpus.events(spark, d), "user_id"), _fixed(_event_words(spark, d)), how)


def _exact_objectives(spark, d):
    """Expectation of the log and log of the expectation under the fixed model, over the events as parallel paths."""
    out = sentence_em.objectives(_ids(corpus.events(spark, d), "user_id"), _fixed(_event_words(spark, d)))
    return spark.createDataFrame([(k, round(float(v), 4)) for k, v in out.items()], "objective string, value double")


def _own_bounds(spark, d):
    """Each sequence bounded by a tagger that knows each symbol alone, beside its likelihood."""
    hmm = _fixed(_event_words(spark, d))
    even = Hmm(hmm.words, hmm.tags, np.array([[1 / 3] * 3, [1 / 3] * 3, [0.5, 0.5, 0.0]]), hmm.emis, hmm.allowed)
    out = sentence_em.sentence_bounds(_ids(corpus.events(spark, d), "user_id"), hmm, even)
    return out.select("seq_id", F.round("bound", 4).alias("bound"), F.round("exact", 4).alias("exact"))


def _concatenated(spark, d):
    """Expected words and tags of the events as one long string."""
    hmm = _fixed(_event_words(spark, d))
    y = sentence_em.concatenated_counts(corpus.events(spark, d), hmm, 4)[2]
    return spark.createDataFrame([(w, tag, round(float(y[i, j]), 3)) for i, tag in enumerate(hmm.tags) for j, w in enumerate(hmm.words)], "word string, tag string, expected double")


def _unknown_words(spark, d):
    """Held-out likelihood of the fixed model with an unknown symbol, which the most frequent event is here."""
    words = _event_words(spark, d)
    hmm = _fixed(words[1:] + [corpus.UNKNOWN])
    out = measures.heldout_loglik(_ids(corpus.events(spark, d), "user_id"), hmm)
    return out.select("sentences", "words", F.round("loglik", 3).alias("loglik"))


def _role_taggers(spark, d):
    """Taggers read off tagged turns, scored on the same turns: by symbol, by pair with its one tagging, by window."""
    r = corpus.roles(spark, d)
    gold = workloads.role_pairs(spark, d).withColumnRenamed("tag", "gold")
    majority = decode.majority_tags(gold.withColumnRenamed("gold", "tag"))
    found = {"majority": gold.join(majority, "word", "left")}
    tags = sorted(x[0] for x in gold.select("gold").distinct().collect())
    local = decode.local_classifier(r, 2)
    share = [F.coalesce(F.max(F.when(F.col("tag") == k, F.col("p"))), F.lit(0.0)) for k in tags]
    phi = local.groupBy("hist", "word").agg(F.array(*share).alias("phi"))
    fast = decode.fast_tag(r.select(F.col("conv_id").alias("seq_id"), "words"), phi, tags, 2)
    found["local_classifier"] = gold.join(fast.select("seq_id", "pos", "tag"), ["seq_id", "pos"], "left")
    one = _one_tagging(spark, d)
    pair = gold.join(r.select(F.col("conv_id").alias("seq_id"), "words"), "seq_id").withColumn("gram", F.expr("if(pos = 0, array_join(slice(words, 1, 2), ' '), array_join(slice(words, pos, 2), ' '))"))
    pair = pair.join(one, "gram", "left").withColumn("tag", F.expr("if(pos = 0, split(tags, ' ')[0], split(tags, ' ')[1])"))
    found["one_tagging"] = pair
    rows = [x.agg(F.lit(how).alias("method"), F.sum(F.when(F.col("tag") == F.col("gold"), 1).otherwise(0)).cast("long").alias("correct"), F.count("*").alias("total")) for how, x in found.items()]
    return rows[0].unionByName(rows[1]).unionByName(rows[2])


def _supervised(spark, d):
    """EM from a start that tagged turns give: likelihood rises from there, accuracy need not."""
    r = corpus.roles(spark, d)
    gold, hmm = workloads.role_pairs(spark, d), _roles_start(spark, d)
    hmm = init_hmm(hmm.words, hmm.tags, how="supervised", counts=tagged_counts(r, hmm.words, hmm.tags))
    s, rows = _ids(r, "conv_id"), []

    def note(i: int, model: Hmm) -> None:
        hit = measures.tag_accuracy(sentence_em.tag(s, model), gold).first()
        rows.append((i, round(sentence_em.loglik(s, model).agg(F.sum("loglik")).first()[0], 4), hit.correct, hit.total))

    note(-1, hmm)
    sentence_em.sentence_em(s, hmm, 4, each=note)
    return spark.createDataFrame(rows, "iteration int, loglik double, correct long, total long")


def _corpora(spark, d):
    """Training on the distributions of the other symbol corpora, at the order of text."""
    rows = []
    for name in ("lineitem", "orders", "parts"):
        lm = _lm(spark, d, name, 5)
        r = replicated.replicate(lm, len(_TAGS))
        log = replicated.variational_em(r, workloads.start_model(r.words, _TAGS), _sentences(lm), 3)[1]
        rows += [(name, x["iteration"], round(float(x["bound"]), 5)) for x in log]
    return spark.createDataFrame(rows, "corpus string, iteration int, bound double")


def _ablations(spark, d):
    """Orders, cutoffs and estimators: arcs kept, and the bound and held-out likelihood that training reaches."""
    train, held = corpus.split(corpus.lineitem(spark, d), 0.1)
    train, held, rows = settle(train), settle(_ids(held, "l_orderkey")), []
    for order, cutoff, kind in ((2, 3, "residual"), (3, 3, "residual"), (4, 3, "residual"), (5, 3, "residual"), (5, 20, "residual"), (3, 3, "leftover"), (3, 3, "absolute"), (3, 3, "witten_bell")):
        lm = workloads.language_model(train, order, cutoff, kind)
        m = compact.collect(lm)
        hmm, _, log = compact.variational_em(m, workloads.start_model([*m.words, corpus.UNKNOWN], _TAGS), 1e4, 5)
        rows.append((order, cutoff, kind, len(m.k), round(float(log[-1]["bound"]), 4), round(measures.heldout_loglik(held, hmm).first().per_word, 4)))
    return spark.createDataFrame(rows, "max_n int, cutoff int, estimator string, arcs long, bound double, per_word double")


def _encoded(spark, d):
    """Event sequences in the numbers of their vocabulary."""
    s = _ids(corpus.events(spark, d), "user_id")
    return corpus.encode(s, corpus.vocab(s)).select("seq_id", F.array_join("wids", " ").alias("wids"))


# -- wider, later, longer and smaller families


def _traces(runs: Callable) -> Query:
    """Bounds by variant and iteration of what ``runs`` trains on the events' automaton."""

    def run(spark, d):
        lm = _lm(spark, d)
        m = compact.collect(lm)
        rows = [(name, r["iteration"], round(float(r["bound"]), 6)) for name, log in runs(m, workloads.start_model(m.words, _TAGS), _sentences(lm)) for r in log]
        return spark.createDataFrame(rows, "variant string, iteration int, bound double")

    return run


def _delays(m, hmm, n):
    for delay in (0, 1, 2):
        yield f"delay {delay}", compact.variational_em(families.with_memory(m, delay, delay), hmm, n, 3)[2]


def _widths(m, hmm, n):
    for words in (0, 3, 4):
        yield f"memory {words}", compact.variational_em(families.with_memory(m, words), hmm, n, 3)[2]


def _ranks(m, hmm, n):
    for rank in (1, 2):
        yield f"rank {rank}", families.low_rank_em(m, hmm, n, rank, 5)[2]


def _orders(m, hmm, n):
    for n_q, n_p in ((1, 2), (2, 2), (1, 3), (2, 3)):
        start = families.HigherHmm.begin(m.words, ["A", "B"], n_p - 1)
        yield f"n_q {n_q}, n_p {n_p}", families.general_em(m, start, n, n_q, 2)[2]


def _series(m, hmm, n):
    """Parallel blocks beside a series that brings the future up to date after each state, from one start and model."""
    a = b = compact.init_phi(m, hmm)
    rows: dict[str, list] = {"parallel": [], "series": []}
    for i in range(4):
        a, b = compact.e_step_parallel(m, a, hmm), families.e_step_series(m, b, hmm)
        for name, phi in (("parallel", a), ("series", b)):
            rows[name].append({"iteration": i, "bound": compact.lower_bound(m, phi, hmm)["bound"]})
    return rows.items()


def _drop_in(spark, d):
    """EM on the automaton taken for one uncertain sentence: the log of the expectation rises, the expectation of the log need not."""
    hmm = _roles_start(spark, d)
    kinds = corpus.dedup_sentences(corpus.roles(spark, d)).orderBy("words").collect()
    m = compact.union_machine([list(r.words) for r in kinds], hmm.words, [r.mult for r in kinds])
    log = semiring.drop_in_em(m, hmm, 5)
    return spark.createDataFrame([(r["iteration"], round(float(r["log_of_expectation"]), 4), round(float(r["expectation_of_log"]), 4)) for r in log], "iteration int, log_of_expectation double, expectation_of_log double")


def _table_optimisers(spark, d):
    """Bounds on tables: parallel steps, damped, guarded, and both ascents, from one start."""
    lm = _lm(spark, d)
    n, tables = _sentences(lm), distributed.prepare(lm)
    variants = {"parallel": {}, "damped": {"damping": 0.5}, "guarded": {"guard": 2}, "two tags": {"max_tags": 2}, "softmax": {"how": "softmax"}, "projected": {"how": "projected", "step": 0.5}}
    rows = []
    for name, options in variants.items():
        log = distributed.variational_em(lm, _TAGS, n, iters=2, tables=tables, **options)[3]
        rows += [(name, r["iteration"], round(float(r["bound"]), 6), round(float(r["map"]), 3)) for r in log]
    return spark.createDataFrame(rows, "variant string, iteration int, bound double, map double")


def _replicated(spark, d):
    """The pass over stored arcs with broadcast states: the same training as in arrays."""
    lm = _lm(spark, d)
    r = replicated.replicate(lm, len(_TAGS))
    log = replicated.variational_em(r, workloads.start_model(r.words, _TAGS), _sentences(lm), 5)[1]
    return spark.createDataFrame([(x["iteration"], round(float(x["bound"]), 6), round(float(x["map"]), 3)) for x in log], "iteration int, bound double, map double")


def _from_saved(spark, d):
    """Training with the corpus out of reach: from a stored n-gram table alone."""
    path = f"{shared_dir(spark)}/saved-ngrams-{uuid.uuid4().hex}"
    ngrams.save_ngrams(ngrams.prune_by_count(ngrams.count_ngrams(corpus.events(spark, d), 3), 3), path)
    return _trained_on(spark, ngrams.from_ngram_table(spark, path), 3)


def _from_merged(spark, d):
    """Training on the pairs of three domains, counted together."""
    talk = corpus.sentences(load(spark, d, "conversations"), key="conv_id")
    g = ngrams.merge_ngrams([(ngrams.count_ngrams(corpus.documents(spark, d), 2), 2), (ngrams.count_ngrams(corpus.pages(spark, d), 2), 1), (ngrams.count_ngrams(talk, 2), 1)])
    lm = estimate_backoff(settle(g), "residual", 2)
    # Every word of the domains is a state here, which no driver holds: states and emissions stay tables.
    lm = LanguageModel(settle(lm.states), settle(lm.arcs), settle(lm.phi), lm.order, lm.visits)
    log = distributed.variational_em(lm, _TAGS, _sentences(lm), iters=3)[3]
    return spark.createDataFrame([(x["iteration"], round(float(x["bound"]), 5)) for x in log], "iteration int, bound double")


def _trained_on(spark, g: DataFrame, order: int) -> DataFrame:
    lm = estimate_backoff(g, "residual", order)
    r = replicated.replicate(lm, len(_TAGS))
    log = replicated.variational_em(r, workloads.start_model(r.words, _TAGS), _sentences(lm), 3)[1]
    return spark.createDataFrame([(x["iteration"], round(float(x["bound"]), 5)) for x in log], "iteration int, bound double")


def _sizes(spark, d):
    m = compact.collect(_lm(spark, d, "lineitem"))
    size = measures.machine_size(m, 3)
    return spark.createDataFrame([tuple(map(int, (size["states"], size["arcs"], size["phi"], size["intersected"])))], "states long, arcs long, phi long, intersected long")


def _agreement(spark, d):
    """How often the memorised tagger and the model's best path agree."""
    s = _ids(corpus.events(spark, d), "user_id")
    lm = workloads.language_model(s, 3, 3)
    m = compact.collect(lm)
    hmm, phi, _ = compact.variational_em(m, workloads.start_model(m.words, _TAGS), _sentences(lm), 3)
    rows = [(m.names[a], m.words[w], [float(x) for x in p]) for a, w, p in zip(m.src, m.word, phi, strict=True)]
    fast = decode.fast_tag(s, spark.createDataFrame(rows, "hist string, word string, phi array<double>"), _TAGS, 3)
    return measures.tagger_agreement(fast, sentence_em.tag(s, hmm)).select("correct", "total")


# -- events by window


def _stamp(df: DataFrame, *names: str) -> DataFrame:
    return df.select(*(F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(c) if c in names else F.col(c) for c in df.columns))


def _streamed(spark, make: Callable[[DataFrame], DataFrame], d: str, *names: str) -> DataFrame:
    """What a query over the events as a stream of files gives once all files are read."""
    stream = make(bigrams.event_stream(spark, f"{d}/events.parquet"))
    return _stamp(bigrams.run_to_files(stream, f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"), *names)


def _windows(window: str, slide: str | None) -> Query:
    return lambda spark, d: _streamed(spark, lambda e: bigrams.symbol_counts(e, window, slide), d, "start")


def _sessions(spark, d):
    return _streamed(spark, bigrams.session_counts, d, "start", "end")


def _last_view(spark, d):
    """Each purchase with the time of the user's last view before it."""
    e = load(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    out = relational.asof_join(e.where("event_type = 'purchase'"), e.where("event_type = 'view'").select("user_id", "ts", F.col("ts").alias("seen")), "user_id", "ts", "seen", "last_view")
    return _stamp(out.select("event_id", "last_view"), "last_view")


def _in_sessions(spark, d):
    """Purchases with the start of the session that holds them, by an interval join."""
    e = load(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    sessions = bigrams.session_counts(e).select("user_id", F.col("start").alias("session"), F.unix_seconds("start").alias("b"), F.unix_seconds("end").alias("e"))
    bought = e.where("event_type = 'purchase'").withColumn("s", F.unix_seconds(F.col("ts").cast("timestamp")))
    out = relational.interval_join(bought, sessions, "user_id", F.col("s"), F.col("b"), F.col("e"), 3600)
    return _stamp(out.select("event_id", "session"), "session")


def queries() -> dict[str, Query]:
    return {
        "dedup_sentences_documents": _merged_sentences,
        "split_sizes_documents": _split_sizes,
        "compression_orders_documents": _compression_by_order(3),
        "compression_orders_documents_order5": _compression_by_order(5),
        "ngram_counts_parts": lambda spark, d: ngrams.count_ngrams(corpus.parts(spark, d), 5),
        "ngram_counts_pages": lambda spark, d: ngrams.count_ngrams(corpus.pages(spark, d), 5),
        "lm_from_saved_ngrams": _saved_table,
        "isolated_ngrams_events": _isolated,
        "collapsed_tag_counts": _collapsed,
        "lm_strict_failure": _strict,
        "backoff_closure_events": _closure,
        "backward_mass_lineitem": _backward,
        "forward_mass_warm_start": _warm_sweeps,
        "union_automaton_orders": _union,
        "composed_machine_events": _composed,
        "sentence_logprob_events": _logprob,
        "sampled_sentences_lineitem": _sampled,
        "sentence_loglik_events": _loglik,
        "em_one_step_events": _em_counts,
        "em_isolated_ngrams_trace": _em_on(lambda s: workloads.isolated_ngrams(ngrams.count_ngrams(s, 3), 3)),
        "em_subset_trace": _em_on(lambda s: workloads.subset(s, 0.3)),
        "local_classifier_roles": _local,
        "one_tagging_roles": _one_tagging,
        "spectral_pairs_events": _spectral,
        "vem_init_flows": _init_flows,
        "vem_transition_counts": _transition_counts,
        "vem_matched_trace": _trace(lambda m, h, s: compact.matched_em(m, h, s, 5)),
        "vem_sequential_trace": _trace(lambda m, h, s: compact.variational_em(m, h, s, 5, how="sequential")),
        "vem_damped_trace": _trace(lambda m, h, s: compact.variational_em(m, h, s, 5, damping=0.5)),
        "vem_inner_steps_trace": _trace(lambda m, h, s: compact.variational_em(m, h, s, 5, inner=3)),
        "gradient_methods": _gradients,
        "objective_values": _objectives,
        "marginal_error_events": _marginals,
        "window_ambiguity_events": _step_ambiguity,
        "vem_one_step_events": _step_blocks,
        "vem_one_step_bound_events": _step_bound,
        "vem_one_step_counts_events": _step_counts,
        "fast_tag_fixed_events": _step_tagger,
        "gradient_fixed_events": _step_gradient,
        "expected_value_lineitem": _expected_value,
        "tagger_machine_events": _tagger_machine,
        "tagged_marginals_events": _tagged_marginals,
        "viterbi_fixed_events": _decoded_fixed("viterbi"),
        "posterior_fixed_events": _decoded_fixed("posterior"),
        "exact_objectives_events": _exact_objectives,
        "sequence_bounds_events": _own_bounds,
        "concatenated_counts_events": _concatenated,
        "sentence_loglik_sql_events": lambda spark, d: sentence_em.loglik_sql(_ids(corpus.events(spark, d), "user_id"), _fixed(_event_words(spark, d))).select("seq_id", "words", F.round("loglik", 4).alias("loglik")),
        "supervised_start_roles": _supervised,
        "vem_corpora": _corpora,
        "ablation_training_lineitem": _ablations,
        "encoded_events": _encoded,
        "unknown_words_events": _unknown_words,
        "role_taggers": _role_taggers,
        "vem_delay_trace": _traces(_delays),
        "vem_memory_trace": _traces(_widths),
        "vem_low_rank_trace": _traces(_ranks),
        "vem_tag_orders_trace": _traces(_orders),
        "vem_series_trace": _traces(_series),
        "em_drop_in_trace": _drop_in,
        "vem_table_optimisers": _table_optimisers,
        "vem_replicated_trace": _replicated,
        "vem_from_saved_ngrams": _from_saved,
        "vem_merged_domains": _from_merged,
        "asof_view_events": _last_view,
        "interval_sessions_events": _in_sessions,
        "ngram_counts_documents_en": lambda spark, d: ngrams.count_ngrams(corpus.documents(spark, d, "en"), 2),
        "machine_size_lineitem": _sizes,
        "tagger_agreement_events": _agreement,
        "stream_tumbling_events": _windows("1 hour", None),
        "stream_sliding_events": _windows("2 hours", "1 hour"),
        "stream_session_events": _sessions,
    }


#: Forward and backward sums of the fixed model over the events, by user and place.
_LATTICE = f"""s as ({sql.WORDS['events']}),
    v as (select word, row_number() over (order by word) as j, count(*) over () as n from (select distinct unnest(w) as word from s)),
    o as (select user_id, i, w[i] as word, len(w) as m from (select user_id, w, unnest(range(1, len(w) + 1)) as i from s)),
    e as (select user_id, i, m, word, j / (n * (n + 1) / 2.0) as ea, (n + 1 - j) / (n * (n + 1) / 2.0) as eb from o join v using (word)),
    f as (select user_id, i, m, 0.6::double * ea as a, 0.4::double * eb as b from e where i = 1
      union all select e.user_id, e.i, e.m, (f.a * 0.7::double + f.b * 0.3::double) * e.ea, (f.a * 0.2::double + f.b * 0.6::double) * e.eb from f join e on e.user_id = f.user_id and e.i = f.i + 1),
    z as (select user_id, m, 0.1::double * (a + b) as z from f where i = m)"""
_BACK = """, r as (select user_id, i, 0.1::double as a, 0.1::double as b from e where i = m
      union all select e.user_id, e.i - 1, 0.7::double * e.ea * r.a + 0.2::double * e.eb * r.b, 0.3::double * e.ea * r.a + 0.6::double * e.eb * r.b from r join e on e.user_id = r.user_id and e.i = r.i where r.i > 1)"""


def oracle_sql() -> dict[str, str]:
    flow = sql.visits("events", 3, 3)
    cut = sql.kept("events", 3, 3)
    own = "own as (select hist, sum(use) as own from a where word <> '</s>' group by 1), n as (select visits as n from v where hist = '<s>')"
    leftover = f"""{cut}, h as (select n, cnt, array_to_string(string_split(gram, ' ')[:-2], ' ') as hist, string_split(gram, ' ')[-1] as word from g where n >= 2),
        l as (select hist, word, h.cnt / t.cnt as k from h join (select gram, cnt from g) t on t.gram = h.hist),
        ph as (select hist, array_to_string(string_split(hist, ' ')[2:], ' ') as dest, 1 - sum(k) as k from l group by 1 having 1 - sum(k) > 1e-12),
        sh as (select ph.hist, l.word, ph.k as pk, l.k as lk from ph join l on l.hist = ph.dest where ph.dest <> '' and exists (select 1 from l x where x.hist = ph.hist and x.word = l.word)),
        sc as (select ph.hist, any_value(ph.k) / (1 - sum(lk)) as k from ph join sh using (hist) group by 1)"""
    fixed = sql.fixed_model()
    parts = lambda arcs, flows, i: f"select {i} as step, round(transition + emission + entropy, 6) as bound, round(transition, 6) as transition, round(emission, 6) as emission, round(entropy, 6) as entropy from ({sql.bound(arcs, flows)})"
    paired = lambda a, b, name, rows: f"select hist, word, 'A' as tag, round({a}, 6) as {name} from {rows} union all select hist, word, 'B', round({b}, 6) from {rows}"
    walk = f"""{_LATTICE}, vt as (select user_id, i, m, ln(0.6::double) + ln(ea) as a, ln(0.4::double) + ln(eb) as b, 'A' as pa, 'B' as pb from e where i = 1
      union all select e.user_id, e.i, e.m, greatest(x.a + ln(0.7::double), x.b + ln(0.3::double)) + ln(e.ea), greatest(x.a + ln(0.2::double), x.b + ln(0.6::double)) + ln(e.eb),
        case when x.a + ln(0.7::double) >= x.b + ln(0.3::double) then x.pa else x.pb end || 'A', case when x.a + ln(0.2::double) >= x.b + ln(0.6::double) then x.pa else x.pb end || 'B' from vt x join e on e.user_id = x.user_id and e.i = x.i + 1),
      path as (select user_id, case when a >= b then pa else pb end as p from vt where i = m)"""
    known = "(select word, row_number() over (order by word) - 1 as r, count(*) over () as n from (select distinct unnest(w) as word from s))"
    unknown = f"with recursive {_LATTICE}".replace("v as (select word, row_number() over (order by word) as j, count(*) over () as n from (select distinct unnest(w) as word from s))", f"v as (select word, case when r = 0 then n else r end as j, n from {known})")
    roles = f"""with {sql.ROLES}, x as (select conv_id, turn, tag, word, row_number() over w as i, coalesce(lag(word) over w, '<s>') as hist, lag(word) over w || ' ' || word as gram, lag(tag) over w || ' ' || tag as tags, lead(word) over w as next from r window w as (partition by conv_id order by turn, word, tag)),
        mt as (select word, arg_min(tag, {{'c': -c, 't': tag}}) as best from (select word, tag, count(*) as c from x group by 1, 2) group by 1),
        lt as (select hist, word, arg_min(tag, {{'c': -c, 't': tag}}) as best from (select hist, word, tag, count(*) as c from x group by 1, 2, 3) group by 1, 2),
        ot as (select gram, arg_min(tags, {{'c': -c, 't': tags}}) as tags from (select gram, tags, count(*) as c from x where gram is not null group by 1, 2) group by 1),
        oo as (select x.tag, case when x.i = 1 then string_split(ot.tags, ' ')[1] else string_split(ot.tags, ' ')[2] end as best from x left join ot on ot.gram = case when x.i = 1 then x.word || ' ' || x.next else x.gram end)"""
    score = lambda how, rows: f"select '{how}' as method, cast(sum(case when tag = best then 1 else 0 end) as bigint) as correct, count(*) as total from {rows}"
    return {
        "vem_one_step_events": f"with {fixed} {paired('pa', 'pb', 'q', 'f1')}",
        "vem_one_step_bound_events": f"with {fixed} {parts('f0', 's0', 0)} union all {parts('f1', 's1', 1)}",
        "vem_one_step_counts_events": f"with {fixed} select word, 0 as t, round((select n from n) * sum(mass * pa), 3) as expected from f1 group by 1 union all select word, 1, round((select n from n) * sum(mass * pb), 3) from f1 group by 1",
        "window_ambiguity_events": f"with {fixed} select round(-sum(mass * (pa * ln(pa) + pb * ln(pb))) / sum(mass), 6) as entropy, round(sum(case when least(pa, pb) > 0.05 then mass else 0 end) / sum(mass), 6) as ambiguous from f1",
        "fast_tag_fixed_events": f"""with {fixed}, w as (select user_id, list_concat(['<s>'], w) as w from ({sql.WORDS['events']})), pos as (select user_id, i, w[i] as word, w from (select user_id, w, unnest(range(2, len(w) + 1)) as i from w)),
            tried as (select user_id, i, word, array_to_string(w[i - l:i - 1], ' ') as hist, l from pos, (select unnest([1, 2]) as l) where l <= i - 1)
            select user_id as seq_id, cast(i - 2 as integer) as pos, c.word, arg_max(case when pa >= pb then 'A' else 'B' end, l) as tag from tried c join f1 using (hist, word) group by 1, 2, 3""",
        "gradient_fixed_events": f"with {fixed}, gr as (select hist, word, mass * ((la - ln(pa)) - (lb - ln(pb))) / 2 as g from lo) {paired('g', '-g', 'slope', 'gr')}",
        "expected_value_lineitem": f"with {sql.fixed_model('lineitem')} select round(transition + emission + entropy, 4) as bound from ({sql.bound('f0', 's0')})",
        "tagger_machine_events": f"with {fixed} select hist as src, dest as dst, word, 'A' as tag, round(k * pa, 9) as k from f0 union all select hist, dest, word, 'B', round(k * pb, 9) from f0",
        "tagged_marginals_events": f"with {flow} select a.hist, word, round(use / visits, 6) as k from a join v using (hist) where word <> '</s>'",
        "viterbi_fixed_events": f"with recursive {walk} select e.user_id as seq_id, cast(e.i - 1 as integer) as pos, e.word, substr(p, cast(e.i as integer), 1) as tag from e join path using (user_id)",
        "posterior_fixed_events": f"with recursive {_LATTICE}{_BACK} select e.user_id as seq_id, cast(e.i - 1 as integer) as pos, e.word, case when f.a * r.a >= f.b * r.b then 'A' else 'B' end as tag from f join r on r.user_id = f.user_id and r.i = f.i join e on e.user_id = f.user_id and e.i = f.i",
        "exact_objectives_events": f"with recursive {_LATTICE} select 'expectation_of_log' as objective, round(avg(ln(z)), 4) as value from z union all select 'log_of_expectation', round(ln(avg(z)), 4) from z",
        "sequence_bounds_events": f"""with recursive {_LATTICE}, q as (select user_id, i, m, ea, eb, ea / (ea + eb) as a, eb / (ea + eb) as b from e), pr as (select q.*, lag(a) over w as la, lag(b) over w as lb from q window w as (partition by user_id order by i)),
            bd as (select user_id, sum(a * ln(ea) + b * ln(eb) - a * ln(a) - b * ln(b) + case when i = 1 then a * ln(0.6::double) + b * ln(0.4::double) else la * (a * ln(0.7::double) + b * ln(0.2::double)) + lb * (a * ln(0.3::double) + b * ln(0.6::double)) end + case when i = m then ln(0.1::double) else 0 end) as bound from pr group by 1)
            select user_id as seq_id, round(bound, 4) as bound, round(ln(z), 4) as exact from bd join z using (user_id)""",
        "concatenated_counts_events": f"with recursive {_LATTICE}{_BACK}, y as (select e.word, f.a * r.a / z.z as a, f.b * r.b / z.z as b from f join r on r.user_id = f.user_id and r.i = f.i join z on z.user_id = f.user_id join e on e.user_id = f.user_id and e.i = f.i) select word, 'A' as tag, round(sum(a), 3) as expected from y group by 1 union all select word, 'B', round(sum(b), 3) from y group by 1",
        "unknown_words_events": f"{unknown} select count(*) as sentences, cast(sum(m) as bigint) as words, round(sum(ln(z)), 3) as loglik from z",
        "role_taggers": f"{roles} {score('majority', '(select x.tag, best from x left join mt using (word))')} union all {score('local_classifier', '(select x.tag, best from x left join lt using (hist, word))')} union all {score('one_tagging', 'oo')}",
        "asof_view_events": "select p.event_id, strftime(v.ts, '%Y-%m-%d %H:%M:%S') as last_view from (select * from events where event_type = 'purchase') p asof left join (select user_id, ts from events where event_type = 'view') v on p.user_id = v.user_id and p.ts >= v.ts",
        "interval_sessions_events": "with x as (select *, case when ts > lag(ts) over (partition by user_id order by ts) + interval 30 minutes then 1 else 0 end as cut from events), y as (select *, sum(cut) over (partition by user_id order by ts) as part from x), z as (select event_id, event_type, min(ts) over (partition by user_id, part) as session from y) select event_id, strftime(session, '%Y-%m-%d %H:%M:%S') as session from z where event_type = 'purchase'",
        "ngram_counts_documents_en": f"with {sql.grams('documents_en', 2)} select n, gram, cnt from g",
        "ngram_counts_parts": f"with {sql.grams('parts', 5)} select n, gram, cnt from g",
        "split_sizes_documents": f"with s as (select array_to_string(w, ' ') as k, {sql.SIDE} as side from ({sql.WORDS['documents']})) select case when side < 100000 then 'held_out' else 'train' end as side, count(*) as sentences, count(distinct k) as kinds from s group by 1",
        "dedup_sentences_documents": f"select array_to_string(w, ' ') as sentence, count(*) as mult from ({sql.WORDS['documents']}) group by 1",
        "compression_orders_documents": f"with {sql.kept('documents', 3, 10)} select n, count(*) as ngrams, cast(sum(cnt) as bigint) as occurrences from g group by 1",
        "compression_orders_documents_order5": f"with {sql.kept('documents', 5, 10)} select n, count(*) as ngrams, cast(sum(cnt) as bigint) as occurrences from g group by 1",
        "ngram_counts_pages": f"with {sql.grams('pages', 5)} select n, gram, cnt from g",
        "lm_from_saved_ngrams": f"with {flow} select hist, visits from v",
        "isolated_ngrams_events": f"with {sql.grams('events', 3)} select sentence, cast(sum(cnt) as bigint) as mult from (select regexp_replace(gram, '^<s> | </s>$', '', 'g') as sentence, cnt from g where n = 3) where sentence <> '' group by 1",
        "collapsed_tag_counts": f"with {sql.GOLD} select case when tag in ('num') then tag else string_split(tag, '_')[-1] end as tag, count(*) as cnt from gold group by 1",
        "lm_strict_failure": f"with {leftover} select hist, word, round(k, 6) as k, false as correction from l union all select sh.hist, sh.word, round(-sc.k * lk, 6), true from sh join sc using (hist)",
        "backoff_closure_events": f"with {flow} select hist, hist as anc, 1.0::double as kprod from v union all select hist, string_split(hist, ' ')[2], round(flow / visits, 6) from v where len = 2 and flow > 0",
        "backward_mass_lineitem": f"with {sql.visits('lineitem', 3, 3)} select hist, case when visits > 0 then 1.0 else 0.0 end::double as beta from v",
        "union_automaton_orders": f"with s as ({sql.WORDS['orders']}), x as (select o_custkey as id, unnest(range(0, len(w) + 1)) as i, list_concat(w, ['</s>']) as w from s) select case when i = 0 then '<s>' else id || ':' || i end as src, id || ':' || (i + 1) as dst, w[i + 1] as word, case when i = 0 then round(1 / (select count(*) from s), 9) else 1.0 end as k from x",
        "composed_machine_events": f"""with {sql.grams('events', 2)}, p as (select string_split(gram, ' ')[1] as h, string_split(gram, ' ')[2] as word, cnt from g where n = 2), q as (select h, word, cnt / sum(cnt) over (partition by h) as k from p),
            v as (select word, row_number() over (order by word) as j, count(*) over () as n from (select distinct word from p where word <> '</s>')),
            t as (select * from (values (0, 0, 0.7), (0, 1, 0.2), (1, 0, 0.3), (1, 1, 0.6), (2, 0, 0.6), (2, 1, 0.4)) x(a, b, p))
            select h as src_word, a as src_tag, word, b as tag, round(k * cast(p as double) * case when b = 0 then j else n + 1 - j end / (n * (n + 1) / 2.0), 9) as k from q join v using (word), t""",
        "sentence_logprob_events": f"with {sql.logprob('events', 'residual', 'events')} select key as seq_id, words, round(logprob, 4) as logprob, unseen from sc",
        "sentence_loglik_sql_events": f"with recursive {_LATTICE} select user_id as seq_id, cast(m as integer) as words, round(ln(z), 4) as loglik from z",
        "encoded_events": f"with s as ({sql.WORDS['events']}), c as (select word, row_number() over (order by count(*) desc, word) - 1 as wid from (select unnest(w) as word from s) group by 1), x as (select user_id, i, w[i] as word from (select user_id, w, unnest(range(1, len(w) + 1)) as i from s)) select user_id as seq_id, string_agg(cast(wid as varchar), ' ' order by i) as wids from x join c using (word) group by 1",
        "sentence_loglik_events": f"with recursive {_LATTICE} select user_id as seq_id, cast(m as integer) as words, round(ln(z), 4) as loglik from z",
        "em_one_step_events": f"with recursive {_LATTICE}{_BACK}, y as (select e.word, f.a * r.a / z.z as a, f.b * r.b / z.z as b from f join r on r.user_id = f.user_id and r.i = f.i join z on z.user_id = f.user_id join e on e.user_id = f.user_id and e.i = f.i) select word, 'A' as tag, round(sum(a), 3) as expected from y group by 1 union all select word, 'B', round(sum(b), 3) from y group by 1",
        "local_classifier_roles": f"with {sql.ROLES}, x as (select tag, word, coalesce(lag(word) over (partition by conv_id order by turn, word, tag), '<s>') as hist from r), c as (select hist, word, tag, count(*) as c from x group by 1, 2, 3) select hist, word, tag, round(c / sum(c) over (partition by hist, word), 6) as p from c",
        "one_tagging_roles": f"with {sql.ROLES}, x as (select lag(word) over w || ' ' || word as gram, lag(tag) over w || ' ' || tag as tags from r window w as (partition by conv_id order by turn, word, tag)), c as (select gram, tags, count(*) as c from x where gram is not null group by 1, 2) select gram, arg_min(tags, {{'c': -c, 't': tags}}) as tags from c group by 1",
        "vem_init_flows": f"with {flow}, {own} select hist, cast(t as integer) as tag, round((visits - case when hist = '<s>' then n else 0 end) / n / 3, 6) as mass, round(own / visits / 3, 6) as next from v join own using (hist), n, (select unnest([0, 1, 2]) as t)",
        "vem_transition_counts": f"""with {flow}, {own}, stop as (select hist, use from a where word = '</s>'),
            mass as (select v.hist, (visits - case when v.hist = '<s>' then n else 0 end) / n / 3 as a, case when v.hist = '<s>' then 1.0 else 0 end as begin, coalesce(own, 0) / visits / 3 as b, coalesce(use, 0) / visits as s from v left join own using (hist) left join stop using (hist), n where visits > 0),
            ti as (select unnest([0, 1, 2, 3]) as i), tj as (select unnest([0, 1, 2, 3]) as j)
            select cast(i as integer) as tag_from, cast(j as integer) as tag_to, round(sum(case when i = 3 then begin else a end * case when j = 3 then s else b end), 5) as expected from mass, ti, tj group by 1, 2""",
        "gradient_methods": "select unnest(['semiring', 'two_part', 'backprop', 'implicit']) as method, 0.0::double as distance",
        "marginal_error_events": "select 0.0::double as marginal_error",
        "machine_size_lineitem": f"with {sql.arcs('lineitem', 3, 3)}, moving as (select count(*) as n from a where word <> '</s>') select (select count(*) from st) as states, n as arcs, n * 3 as phi, n * 9 as intersected from moving",
        "stream_tumbling_events": "select strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') as start, event_type as symbol, count(*) as cnt from events group by 1, 2",
        "stream_sliding_events": "select strftime(date_trunc('hour', ts) - to_hours(b), '%Y-%m-%d %H:%M:%S') as start, event_type as symbol, count(*) as cnt from events, (select unnest([0, 1]) as b) group by 1, 2",
        "stream_session_events": "with x as (select user_id, ts, case when ts > lag(ts) over (partition by user_id order by ts) + interval 30 minutes then 1 else 0 end as cut from events), y as (select user_id, ts, sum(cut) over (partition by user_id order by ts) as part from x) select user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') as start, strftime(max(ts) + interval 30 minutes, '%Y-%m-%d %H:%M:%S') as end, count(*) as cnt from y group by user_id, part",
    }
