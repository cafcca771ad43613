"""The hand-checked corpus: a b, a b, a c, b, a b b; orders up to 3, cutoff 2, all 1- and 2-grams kept."""

import math

import pytest

from disttrain.operators import automaton, compact, measures, ngrams, spectral
from disttrain.operators.lm import LanguageModel, estimate_backoff, usage
from disttrain.sources import corpus

SENTENCES = ["a b", "a b", "a c", "b", "a b b"]


@pytest.fixture(scope="module")
def s(spark):
    return spark.createDataFrame([(i, x.split(), 1) for i, x in enumerate(SENTENCES)], "seq_id long, words array<string>, mult long")


@pytest.fixture(scope="module")
def g(s):
    return ngrams.prune_by_count(ngrams.count_ngrams(s, 3), 2).cache()


@pytest.fixture(scope="module")
def lm(g):
    return estimate_backoff(g, "residual", 3)


def as_dict(df, *key):
    return {tuple(r[k] for k in key) if len(key) > 1 else r[key[0]]: r for r in df.collect()}


def test_counts(g):
    got = {r.gram: r.cnt for r in g.collect()}
    assert got == {"<s>": 5, "</s>": 5, "a": 4, "b": 5, "c": 1, "<s> a": 4, "<s> b": 1, "a b": 3, "a c": 1, "b b": 1, "b </s>": 4, "c </s>": 1, "<s> a b": 3, "a b </s>": 2}


def test_usage(g):
    got = {r.gram: r.use for r in usage(g).collect()}
    assert got == {"<s> a": 4, "<s> b": 1, "<s> a b": 3, "a b": 0, "a b </s>": 2, "a c": 1, "b </s>": 2, "b b": 1, "c </s>": 1}


def test_visits_and_weights(lm):
    got = {r.hist: (r.visits, r.flow) for r in lm.visits.collect()}
    assert got == {"<s>": (5, 0), "<s> a": (4, 1), "a": (1, 0), "a b": (3, 1), "b": (3, 0), "c": (1, 0)}
    k = {(r.hist, r.word): (r.dest, r.k) for r in lm.arcs.collect()}
    assert k[("<s>", "a")] == ("<s> a", 0.8) and k[("<s>", "b")] == ("b", 0.2) and k[("<s> a", "b")] == ("a b", 0.75)
    assert k[("a b", "</s>")][1] == pytest.approx(2 / 3) and k[("b", "b")] == ("b", pytest.approx(1 / 3))
    assert {(r.hist, r.dest): r.k for r in lm.phi.collect()} == {("<s> a", "a"): 0.25, ("a b", "b"): pytest.approx(1 / 3)}


def test_relaxation_matches_closed_form(lm):
    swept, sweeps, mass = automaton.forward_mass(lm, tol=1e-9)
    closed = {r.hist: r.alpha for r in automaton.closed_forward_mass(lm).collect()}
    assert mass == pytest.approx(1, abs=1e-8) and sweeps > 4
    for r in swept.collect():
        assert r.alpha == pytest.approx(closed[r.hist], abs=1e-7)
    warm, again, _ = automaton.forward_mass(lm, tol=1e-6, init=automaton.closed_forward_mass(lm))
    assert again <= 8 and warm.count() == 6


def test_backward_mass_is_one(lm):
    assert all(r.beta == pytest.approx(1, abs=1e-6) for r in automaton.backward_mass(lm, 32).collect())


@pytest.mark.parametrize("estimator", ["residual", "leftover", "absolute", "witten_bell"])
def test_weights_sum_to_one(g, estimator):
    lm = estimate_backoff(g, estimator, 3)
    total = lm.arcs.select("hist", "k").unionByName(lm.phi.select("hist", "k")).groupBy("hist").sum("k").collect()
    low = {"": None}
    for r in total:
        if estimator != "leftover" or r.hist not in low:
            assert r[1] == pytest.approx(1), (estimator, r)


def test_strict_failure_leaves_no_double_path(g):
    lm = estimate_backoff(g, "leftover", 3)
    arcs, phi = automaton.strict_failure(lm)
    chain = automaton.backoff_closure(LanguageModel(lm.states, lm.arcs, phi, 3))
    total = arcs.withColumnRenamed("hist", "anc").join(chain, "anc").selectExpr("hist", "kprod * k as p").groupBy("hist").sum("p").collect()
    assert all(r[1] == pytest.approx(1) for r in total)


def test_logprob_of_a_sentence(lm, spark):
    s = spark.createDataFrame([(0, ["a", "c"], 1), (1, ["b", "b"], 1)], "seq_id long, words array<string>, mult long")
    got = {r.seq_id: r.logprob for r in automaton.sentence_logprob(lm, s).collect()}
    assert got[0] == pytest.approx(math.log(0.8 * 0.25 * 1.0))
    assert got[1] == pytest.approx(math.log(0.2 / 3 * 2 / 3))
    assert measures.lm_perplexity(lm, s).first().unseen == 0


def test_levelwise_equals_plain(s):
    plain = ngrams.prune_by_count(ngrams.count_ngrams(s, 4), 2)
    level = ngrams.count_ngrams_levelwise(s, 4, 2)
    assert sorted(map(tuple, plain.collect())) == sorted(map(tuple, level.collect()))


def test_table_round_trip(spark, g, tmp_path):
    ngrams.save_ngrams(g, str(tmp_path / "g"))
    back = ngrams.from_ngram_table(spark, str(tmp_path / "g"))
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, g.collect()))


def test_entropy_pruning_is_closed_under_parts(s):
    g = ngrams.count_ngrams(s, 3).cache()
    kept = {r.gram for r in ngrams.prune_by_entropy(g, 0.01).collect()}
    for gram in kept:
        w = gram.split(" ")
        if len(w) > 1:
            assert " ".join(w[1:]) in kept and " ".join(w[:-1]) in kept


def test_machines_of_sentences(s):
    line = automaton.straight_line(s)
    assert line.count() == sum(len(x.split()) + 1 for x in SENTENCES)
    tree = {(r.src, r.word): r.k for r in automaton.prefix_tree(s).collect()}
    assert tree[("<s>", "a")] == pytest.approx(0.8) and tree[("<s> a", "b")] == pytest.approx(0.75)
    assert automaton.union_automaton(s).where("src = '<s>'").agg({"k": "sum"}).first()[0] == pytest.approx(1)
    assert automaton.concat_automaton(s).count() == line.count()


def test_ambiguity(spark):
    arcs = spark.createDataFrame([("0", "1", "a"), ("0", "2", "a"), ("1", "3", "b"), ("2", "3", "c")], "src string, dst string, word string")
    assert automaton.is_unambiguous(arcs, "0", ["3"])
    twice = arcs.unionByName(spark.createDataFrame([("2", "3", "b")], "src string, dst string, word string"))
    assert not automaton.is_unambiguous(twice, "0", ["3"])


def test_samples_come_from_the_automaton(lm):
    rows = automaton.sample_sentences(lm, 200, seed=3).collect()
    assert len(rows) == 200
    share = sum(r.words[0] == "a" for r in rows) / 200
    assert 0.65 < share < 0.95


def test_unfinished_samples_are_an_error(lm):
    with pytest.raises(RuntimeError):
        automaton.sample_sentences(lm, 20, seed=3, most=2)


def test_compact_machine(lm):
    m = compact.collect(lm)
    alpha, _ = m.forward()
    assert abs(alpha - m.alpha).max() < 1e-9
    assert (m.alpha[m.src] * m.k).sum() == pytest.approx(2.0)
    with pytest.raises(ValueError):
        compact.collect(lm, most_arcs=2)


def test_odd_texts(spark):
    docs = spark.createDataFrame([(1, None), (2, ""), (3, "Ä b. c"), (4, "...")], "doc_id long, text string")
    assert [r.words for r in corpus.sentences(docs).orderBy("doc", "place").collect()] == [["ä", "b"], ["c"]]
    assert ngrams.count_ngrams(corpus.sentences(docs.where("doc_id < 3")), 3).count() == 0


def test_split_keeps_copies_together(s):
    train, held = corpus.split(s.unionByName(s), 0.5)
    assert not {tuple(r.words) for r in train.collect()} & {tuple(r.words) for r in held.collect()}


def test_rare_words_become_unknown(spark, s):
    got = corpus.replace_rare(s, corpus.vocab(s, 2)).collect()
    assert ["a", "<unk>"] in [r.words for r in got] and len(got) == 5


def test_spectral_keeps_rare_symbols(spark):
    rows = [(i, x.split(), 1) for i, x in enumerate(["a b c a", "a b d a", "b a a b"] * 3)]
    g = ngrams.count_ngrams(spark.createDataFrame(rows, "seq_id long, words array<string>, mult long"), 3).where("not gram like '%s>%'")
    model = spectral.spectral_hmm(g, 2, most=2)
    assert model[0] == ["a", "b", corpus.UNKNOWN] and model[4] == pytest.approx(2 / 12)
    assert spectral.spectral_prob(model, ["b", "c"]) == spectral.spectral_prob(model, ["b", "d"])
