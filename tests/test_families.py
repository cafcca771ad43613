"""Variational families and their updates against each other, against explicit machines and against strings written out."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from disttrain.functions.kernels import forward_backward
from disttrain.operators import automaton, compact, distributed, families, measures, replicated, semiring, sentence_em
from disttrain.operators.hmm import init_hmm
from disttrain.plans import workloads
from disttrain.sources import corpus


@pytest.fixture(scope="module")
def small():
    """Four strings over three words as a union, whose states have one way in."""
    return compact.union_machine([list(s) for s in ("xyz", "xx", "zyxz", "y")], list("xyz"), [2, 1, 1, 3])


@pytest.fixture(scope="module")
def cyclic():
    rng = np.random.default_rng(0)
    w = rng.random((4, 6))
    w /= w.sum(axis=1, keepdims=True)
    w[0, 3:] = w[1, 3:] = 0
    w[:2] /= w[:2].sum(axis=1, keepdims=True)
    w[:2, :3] *= 0.7
    src = np.repeat(np.arange(4), 3)
    m = compact.Machine(list("abcd"), np.array([1, 1, 2, 2]), 2, src, rng.integers(0, 4, 12), rng.integers(0, 3, 12), w[:, :3].ravel(), np.array([2, 3]), np.array([0, 1]), w[2:, 3], np.array([0.3, 0.3, w[2, 4] + w[2, 5], w[3, 4] + w[3, 5]]), list("xyz"))
    m.alpha, _ = m.forward()
    return m


@pytest.fixture(scope="module")
def hmm():
    h = init_hmm(list("xyz"), ["A", "B"], how="random", seed=1)
    h.trans[2, 2] = 1e-3
    return h


def strings(m, most):
    """Probability of every word string of up to ``most`` arcs, by walking all paths."""
    out, todo = {}, [(m.start, (), 1.0)]
    while todo:
        s, w, p = todo.pop()
        if m.stop[s]:
            out[w] = out.get(w, 0) + p * m.stop[s]
        if len(w) < most:
            todo += [(m.dst[a], (*w, int(m.word[a])), p * m.k[a]) for a in np.flatnonzero(m.src == s)]
        todo += [(m.phi_dst[a], w, p * m.phi_k[a]) for a in np.flatnonzero(m.phi_src == s)]
    return out


@pytest.mark.parametrize("memory", [1, 2, 3])
def test_memory_keeps_the_distribution(cyclic, memory):
    wide = families.with_memory(cyclic, memory)
    assert wide.states > cyclic.states
    want, got = strings(cyclic, 4), strings(wide, 4)
    assert want.keys() == got.keys() and all(got[w] == pytest.approx(p) for w, p in want.items())


@pytest.mark.parametrize("delay", [1, 2])
def test_late_tags_keep_words_and_order(small, cyclic, delay, hmm):
    late = families.with_memory(small, delay, delay)
    # Every path still tags all its words in order.
    assert np.bincount(late.word, late.alpha[late.src] * late.k, 3) == pytest.approx(np.bincount(small.word, small.alpha[small.src] * small.k, 3))
    exact = compact.matched_bound(small, compact.e_step_matched(small, hmm), hmm)
    assert compact.matched_bound(late, compact.e_step_matched(late, hmm), hmm) == pytest.approx(exact)
    far = families.with_memory(cyclic, delay, delay)
    assert np.bincount(far.word, far.alpha[far.src] * far.k, 3) == pytest.approx(np.bincount(cyclic.word, cyclic.alpha[cyclic.src] * cyclic.k, 3), abs=1e-8)
    a, _, bt = compact.flows(far, compact.init_phi(far, hmm))
    assert np.allclose(a.sum(axis=1), far.alpha, atol=1e-8) and np.allclose(bt.sum(axis=1), 1, atol=1e-8)


def test_a_window_on_both_sides_can_only_help(cyclic, hmm):
    best = []
    for delay in (0, 1, 2):
        m = families.with_memory(cyclic, 2, delay)
        phi = compact.init_phi(m, hmm)
        for _ in range(40):
            phi = compact.e_step_parallel(m, phi, hmm)
        best.append(compact.lower_bound(m, phi, hmm)["bound"])
    exact = compact.matched_bound(cyclic, compact.e_step_matched(cyclic, hmm), hmm)
    assert max(best) <= exact + 1e-9 and best[1] >= best[0] - 1e-6


def test_low_rank_is_between_nothing_and_all(cyclic, hmm):
    phi = compact.init_phi(cyclic, hmm)
    full = compact.e_step_parallel(cyclic, phi, hmm)
    assert np.allclose(families.e_step_low_rank(cyclic, phi, hmm, 1), full)  # Two tags have one free logit.
    three = init_hmm(list("xyz"), ["A", "B", "C"], how="random", seed=3)
    log = {r: families.low_rank_em(cyclic, three, 10, r, 4)[2][-1]["bound"] for r in (1, 2)}
    assert log[2] >= log[1] - 0.05


def test_general_orders(small, cyclic):
    """At one and two tags the general machine is the special one; matched orders close the gap on single paths."""
    h = families.HigherHmm.begin(list("xyz"), ["A", "B"], 1, seed=2)
    flat = init_hmm(list("xyz"), ["A", "B"])
    flat.trans, flat.emis = h.trans, h.emis
    phi = compact.init_phi(cyclic, flat)
    g = families.general_machine(cyclic, phi[:, None, :], h, 1)
    assert semiring.expected_value(g) == pytest.approx(compact.lower_bound(cyclic, phi, flat)["bound"])
    for n_q, n_p in ((1, 2), (2, 2), (1, 3), (2, 3), (3, 3)):
        start = families.HigherHmm.begin(list("xyz"), ["A", "B"], n_p - 1, seed=2)
        log = families.general_em(small, start, 7, n_q, 4)[2]
        assert log[-1]["bound"] >= log[0]["bound"] - 1e-9
    # A second-order model's likelihood by writing tags out.
    start = families.HigherHmm.begin(list("xyz"), ["A", "B"], 2, seed=2)
    exact = 0.0
    for s, p in strings(small, 4).items():
        total = 0.0
        for t in itertools.product(range(2), repeat=len(s)):
            full = (2, 2, *t)
            q = np.prod([start.trans[full[i], full[i + 1], full[i + 2]] * start.emis[t[i], s[i]] for i in range(len(s))])
            total += q * start.trans[full[-2], full[-1], 2]
        exact += p * np.log(total)
    phi = np.full((len(small.k), 9, 2), 0.5)
    for _ in range(30):
        g = families.general_machine(small, phi, start, 3)
        mass, shape = np.zeros((len(small.k) * 9, 2)), (len(small.k) * 9, 2)
        forward, _ = semiring.relax(g)
        has = g.block >= 0
        np.add.at(mass, (g.block[has], g.tag[has]), (forward[g.src] * g.base)[has])
        step = np.where(mass > 0, semiring.gradient(g, shape) / np.maximum(mass, 1e-300), 0)
        z = np.log(phi.reshape(shape)) + step
        phi = (np.exp(z - z.max(axis=1, keepdims=True)) / np.exp(z - z.max(axis=1, keepdims=True)).sum(axis=1, keepdims=True)).reshape(phi.shape)
    assert semiring.expected_value(families.general_machine(small, phi, start, 3)) == pytest.approx(exact)


def test_backward_series_is_exact_on_sentences(small, cyclic, hmm):
    phi = families.backward_series(small, hmm)
    assert np.allclose(phi, compact.e_step_matched(small, hmm))
    x, _, _ = compact.matched_counts(small, phi)
    parts = [(p, forward_backward(hmm.trans, hmm.emis, np.array([s]), np.ones(1))[1]) for s, p in strings(small, 4).items()]
    assert np.allclose(x, sum(p * c for p, c in parts))
    with pytest.raises(ValueError):
        families.backward_series(cyclic, hmm)


def test_series_of_blocks_is_no_worse(cyclic, hmm):
    a = b = compact.init_phi(cyclic, hmm)
    for _ in range(6):
        a, b = compact.e_step_parallel(cyclic, a, hmm), families.e_step_series(cyclic, b, hmm)
        assert np.allclose(b.sum(axis=1), 1)
    assert compact.lower_bound(cyclic, b, hmm)["bound"] >= compact.lower_bound(cyclic, a, hmm)["bound"] - 1e-3


def test_implicit_gradient_is_the_explicit_one(cyclic, hmm):
    phi = compact.init_phi(cyclic, hmm)
    got, total = families.implicit_gradient(cyclic, phi, hmm)
    assert np.allclose(got, semiring.gradient(semiring.tagged_machine(cyclic, phi, hmm), phi.shape, "two_part"), atol=1e-7)
    # Raising one parameter alone raises the total probability of all paths.
    eps = 1e-6
    up = phi.copy()
    up[3, 0] += eps
    k = semiring.relax(semiring.tagged_machine(cyclic, up, hmm))[0][-1]
    assert total[3, 0] > 0 and (k - 1) / eps == pytest.approx(total[3, 0], rel=1e-3)


def test_drop_in_raises_the_wrong_objective(small, hmm):
    log = semiring.drop_in_em(small, hmm, 4, prior=1e-6)
    score = [r["log_of_expectation"] for r in log]
    assert all(b >= a - 1e-9 for a, b in zip(score, score[1:], strict=False)) and all(r["log_of_expectation"] >= r["expectation_of_log"] for r in log)


def test_sentence_bounds_and_chains(spark, hmm):
    s = spark.createDataFrame([(i, list(x), m) for i, (x, m) in enumerate((("xyz", 2), ("xx", 1), ("zyxz", 1)))], "seq_id long, words array<string>, mult long")
    other = init_hmm(list("xyz"), ["A", "B"], how="random", seed=9)
    for r in sentence_em.sentence_bounds(s, hmm, other).collect():
        assert r.bound <= r.exact + 1e-9
    for r in sentence_em.sentence_bounds(s, hmm, hmm).collect():
        assert r.bound == pytest.approx(r.exact)
    whole = sentence_em.e_step(sentence_em.encoded(s, hmm), hmm)
    for chains in (1, 2):
        score, x, y = sentence_em.concatenated_counts(s, hmm, chains)
        assert score == pytest.approx(whole[0]) and np.allclose(x, whole[1]) and np.allclose(y, whole[2])


def test_unknown_words_are_nobody_elses(spark, hmm):
    s = spark.createDataFrame([(0, ["x", "y"]), (1, ["new", "y"])], "seq_id long, words array<string>")
    a, b = (r.loglik for r in sentence_em.loglik(s, hmm).orderBy("seq_id").collect())
    assert b < a and np.isfinite(b)
    named = init_hmm(["x", "y", corpus.UNKNOWN], ["A", "B"], how="random", seed=4)
    got = sentence_em.loglik(s, named).orderBy("seq_id").collect()[1].loglik
    want = forward_backward(named.trans, named.emis, np.array([[2, 1]]), np.ones(1))[0][0]
    assert got == pytest.approx(want) and sentence_em.tag(s, hmm).count() == 4


@pytest.fixture(scope="module")
def events(spark, sf):
    return workloads.language_model(corpus.events(spark, sf), 3, 3)


def test_replicated_training_is_compact_training(events):
    n = float(events.visits.where(F.col("hist") == corpus.START).first().visits)
    m = compact.collect(events)
    h = workloads.start_model(m.words, ["A", "B"])
    phi = h.emis[:, m.word].T / h.emis[:, m.word].T.sum(axis=1, keepdims=True)
    want = compact.variational_em(m, h, n, 3, phi=phi)
    r = replicated.replicate(events, 2)
    got = replicated.variational_em(r, h, n, 3)
    assert r.words == m.words and np.allclose([x["bound"] for x in got[1]], [x["bound"] for x in want[2]])
    assert np.allclose(got[0].trans, want[0].trans) and np.allclose(got[0].emis, want[0].emis)
    assert np.allclose([x["map"] for x in got[1]], [x["map"] for x in want[2]])
    with pytest.raises(ValueError):
        replicated.replicate(events, 2, most_values=10)
    assert len(replicated.variational_em(r, h, n, 20, tol=1e9)[1]) == 2


def test_table_steps_improve(events):
    n = float(events.visits.where(F.col("hist") == corpus.START).first().visits)
    tables = distributed.prepare(events)
    for options in ({"damping": 0.5}, {"guard": 2}, {"how": "softmax"}, {"how": "projected", "step": 0.5}):
        log = distributed.variational_em(events, ["A", "B"], n, iters=2, tables=tables, **options)[3]
        assert log[1]["bound"] >= log[0]["bound"] - 1e-9, options
    trans, emis, _, _ = distributed.variational_em(events, ["A", "B"], n, iters=1, tables=tables)
    again = distributed.variational_em(events, ["A", "B"], n, iters=1, tables=tables, start=(trans, emis))
    assert np.isfinite(again[3][0]["map"]) and len(again[3]) == 1


def test_tagger_composes_with_the_automaton(events):
    tables = distributed.prepare(events)
    emis = distributed.dictionary_emissions(tables.arcs, ["A", "B"], None)
    total = F.expr("aggregate(e, 0D, (x, y) -> x + y)")
    arcs = events.arcs.where("dest is not null").select(F.col("hist").alias("src"), F.col("dest").alias("dst"), "word", "k")
    phi = tables.arcs.join(emis, "word").select("hist", "word", F.transform("e", lambda x: x / total).alias("phi")).join(arcs.select(F.col("src").alias("hist"), F.col("dst").alias("dest"), "word"), ["hist", "word"])
    both = families.composed_tagger(arcs, families.q_machine(phi, ["A", "B"]))
    total = both.groupBy("src", "dst", "word").agg(F.sum("k").alias("s")).join(arcs, ["src", "dst", "word"], "right")
    assert total.where("s is null or abs(s - k) > 1e-12").isEmpty() and both.count() == 2 * arcs.count()


def test_samples_of_a_wide_state(spark):
    rows = [(i, [f"w{i % 300}"], 1) for i in range(3000)]
    lm = workloads.language_model(spark.createDataFrame(rows, "seq_id long, words array<string>, mult long"), 2, 1)
    got = automaton.sample_sentences(lm, 3000, seed=1).groupBy("words").count().collect()
    assert sum(r["count"] for r in got) == 3000 and len(got) > 290 and max(r["count"] for r in got) < 40


def test_concatenation_numbers_all_words(spark):
    s = spark.createDataFrame([(i * 70_000, x.split(), 1) for i, x in enumerate(["a b", "c", "a b b"])], "seq_id long, words array<string>, mult long")
    rows = sorted(automaton.concat_automaton(s).select("src", "dst", "word").collect())
    assert [r.src for r in rows] == list(range(9)) and [r.word for r in rows][:4] == ["a", "b", corpus.STOP, "c"] and all(r.dst == r.src + 1 for r in rows)
    assert measures.variational_gap(2.0, 1.5) == 0.5
