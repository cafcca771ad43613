"""Kernels against brute force, machines against each other, training on tables against training in arrays."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from disttrain.functions.kernels import forward_backward, project_simplex, viterbi
from disttrain.operators import compact, decode, distributed, measures, parted, replicated, semiring, sentence_em
from disttrain.operators.hmm import best_permutation, init_hmm, tag_dictionary
from disttrain.plans import registry, workloads
from disttrain.sources import corpus


@pytest.fixture(scope="module")
def tiny():
    rng = np.random.default_rng(0)
    w = rng.random((4, 6))
    w /= w.sum(axis=1, keepdims=True)
    w[0, 3:] = w[1, 3:] = 0
    w[:2] /= w[:2].sum(axis=1, keepdims=True)
    w[:2, :3] *= 0.7
    src = np.repeat(np.arange(4), 3)
    m = compact.Machine(list("abcd"), np.array([1, 1, 2, 2]), 2, src, rng.integers(0, 4, 12), rng.integers(0, 3, 12), w[:, :3].ravel(), np.array([2, 3]), np.array([0, 1]), w[2:, 3], np.array([0.3, 0.3, w[2, 4] + w[2, 5], w[3, 4] + w[3, 5]]), list("xyz"))
    m.alpha, _ = m.forward()
    h = init_hmm(list("xyz"), ["A", "B"], how="random", seed=1)
    h.trans[2, 2] = 1e-3
    return m, h, compact.init_phi(m, h)


def test_forward_backward_against_enumeration():
    h = init_hmm(list("xyz"), ["A", "B"], how="random", seed=2)
    words = np.array([[0, 2, 1], [1, 1, 0]])
    score, counts, post = forward_backward(h.trans, h.emis, words, np.ones(2))
    for i in range(2):
        p = {t: h.trans[2, t[0]] * h.trans[t[0], t[1]] * h.trans[t[1], t[2]] * h.trans[t[2], 2] * np.prod(h.emis[list(t), words[i]]) for t in itertools.product(range(2), repeat=3)}
        assert score[i] == pytest.approx(np.log(sum(p.values())))
        assert post[i, 1, 0] == pytest.approx(sum(v for t, v in p.items() if t[1] == 0) / sum(p.values()))
        assert tuple(viterbi(h.trans, h.emis, words)[0][i]) == max(p, key=p.get)
    assert counts.sum() == pytest.approx(8)


def test_projection():
    x = project_simplex(np.array([[0.2, 0.9, 5.0], [0.5, 0.4, 0.3]]), np.array([[True, True, False], [True, True, True]]))
    assert x.sum(axis=1) == pytest.approx([1, 1]) and x[0, 2] == 0


def test_bound_agrees_with_explicit_machine(tiny):
    m, h, phi = tiny
    g = semiring.tagged_machine(m, phi, h)
    bound = compact.lower_bound(m, phi, h)["bound"]
    assert semiring.expected_value(g) == pytest.approx(bound)
    assert semiring.expected_value(g, "forward_backward") == pytest.approx(bound)


def test_gradients_agree(tiny):
    m, h, phi = tiny
    g = semiring.tagged_machine(m, phi, h)
    two, semi, back = (semiring.gradient(g, phi.shape, x) for x in ("two_part", "semiring", "backprop"))
    assert np.allclose(two, semi) and np.allclose(two, back, atol=1e-8)
    apart = two - compact.gradient(m, phi, h)
    assert np.allclose(apart, apart.mean(axis=1, keepdims=True))
    eps = 1e-6
    for a in (0, 5, 11):
        up, down = phi.copy(), phi.copy()
        up[a] += [eps, -eps]
        down[a] -= [eps, -eps]
        slope = (compact.lower_bound(m, up, h)["bound"] - compact.lower_bound(m, down, h)["bound"]) / (2 * eps)
        assert slope == pytest.approx(two[a, 0] - two[a, 1], rel=1e-3, abs=1e-6)


def test_block_step_is_a_maximum(tiny):
    m, h, phi = tiny
    arc = next(a for a in range(12) if m.src[a] != m.dst[a])
    best = compact.lower_bound(m, compact.e_step_block(m, phi, h, arc), h)["bound"]
    for x in np.linspace(0.01, 0.99, 25):
        other = phi.copy()
        other[arc] = [x, 1 - x]
        assert compact.lower_bound(m, other, h)["bound"] <= best + 1e-9


def test_matched_orders_beat_single_tags(tiny):
    m, h, phi = tiny
    best = compact.matched_bound(m, compact.e_step_matched(m, h), h)
    assert best == pytest.approx(compact.value_to_go(m, h)[m.start, 2])
    for _ in range(20):
        phi = compact.e_step_parallel(m, phi, h)
    assert compact.lower_bound(m, phi, h)["bound"] <= best + 1e-9
    assert compact.matched_bound(m, compact.closed_form_phi(m, h, "arithmetic"), h) <= best + 1e-9
    assert semiring.log_expected_likelihood(m, h) >= best


def test_union_of_sentences_is_ordinary_em():
    h = init_hmm(list("xyz"), ["A", "B"], how="random", seed=1)
    sentences = ["xyz", "xx", "zyx"]
    u = compact.union_machine([list(s) for s in sentences], list("xyz"))
    phi = compact.e_step_matched(u, h)
    x, _, _ = compact.matched_counts(u, phi)
    parts = [forward_backward(h.trans, h.emis, np.array([["xyz".index(c) for c in s]]), np.ones(1)) for s in sentences]
    assert np.allclose(x, sum(p[1] for p in parts) / 3)
    assert compact.matched_bound(u, phi, h) == pytest.approx(sum(p[0][0] for p in parts) / 3)


def test_union_merges_equal_sentences():
    h = init_hmm(list("xyz"), ["A", "B"], how="random", seed=1)
    one = compact.union_machine([list(s) for s in ("xyz", "xx", "xx", "xx")], list("xyz"))
    two = compact.union_machine([list(s) for s in ("xyz", "xx")], list("xyz"), [1, 3])
    assert len(two.k) < len(one.k)
    assert semiring.log_expected_likelihood(one, h) == pytest.approx(semiring.log_expected_likelihood(two, h))
    a, b = (compact.matched_bound(u, compact.e_step_matched(u, h), h) for u in (one, two))
    assert a == pytest.approx(b)
    a, b = (compact.lower_bound(u, compact.e_step_parallel(u, compact.init_phi(u, h), h), h)["bound"] for u in (one, two))
    assert a == pytest.approx(b)


def test_optimisers_improve(tiny):
    m, h, _ = tiny
    for log in (compact.variational_em(m, h, 10, 5)[2], compact.variational_em(m, h, 10, 3, how="sequential")[2], compact.variational_em(m, h, 10, 5, guard=True, damping=0.2)[2], compact.gradient_ascent(m, h, 10, 4)[2], compact.gradient_ascent(m, h, 10, 4, how="projected")[2], compact.matched_em(m, h, 10, 3)[2]):
        assert log[-1]["bound"] >= log[1]["bound"] - 1e-9


def test_reduced_families(tiny):
    m, h, phi = tiny
    one = compact.e_step_parallel(m, phi, h, max_tags=1)
    assert (one.max(axis=1) == 1).all()


def test_tables_agree_with_arrays(spark, sf):
    s = corpus.events(spark, sf)
    lm = workloads.language_model(s, 3, 3)
    n = float(lm.visits.where(F.col("hist") == corpus.START).first().visits)
    _, _, phi, log = distributed.variational_em(lm, ["A", "B"], n, iters=3)
    assert log[-1]["bound"] >= log[0]["bound"]
    assert measures.marginal_error(phi).first()[0] < 1e-12
    m = compact.collect(lm)
    rows = {(r.hist, r.word): r.phi for r in phi.collect()}
    own = np.array([rows[(m.names[a], m.words[w])] for a, w in zip(m.src, m.word, strict=True)])
    a, _, bt = compact.flows(m, own)
    assert np.allclose(a.sum(axis=1), m.alpha) and np.allclose(bt.sum(axis=1), 1)
    # Bounds at the same phi and model.
    trans, emis, phi1, log1 = distributed.variational_em(lm, ["A", "B"], n, iters=1, seed=4)
    first = {r.word: r.e for r in distributed.dictionary_emissions(distributed.prepare(lm).arcs, ["A", "B"], None, seed=4).collect()}
    e = np.array([first[w] for w in m.words]).T
    h = init_hmm(m.words, ["A", "B"])
    h.emis = e / e.sum(axis=1, keepdims=True)
    rng = np.random.default_rng(4)
    h.trans = 1 + 0.1 * rng.random((3, 3))
    h.trans[-1, -1] = 0
    h.trans /= h.trans.sum(axis=1, keepdims=True)
    rows = {(r.hist, r.word): r.phi for r in phi1.collect()}
    own = np.array([rows[(m.names[a], m.words[w])] for a, w in zip(m.src, m.word, strict=True)])
    assert compact.lower_bound(m, own, h)["bound"] == pytest.approx(log1[0]["bound"])
    assert np.allclose(own, compact.e_step_parallel(m, h.emis[:, m.word].T / h.emis[:, m.word].T.sum(axis=1, keepdims=True), h))
    tagged = decode.fast_tag(s.select(F.col("user_id").alias("seq_id"), "words"), phi, ["A", "B"], 3)
    assert tagged.where("tag is null").isEmpty()


def test_sentence_em_never_worsens_and_plants_are_found(spark, sf):
    s = workloads.planted(spark, sf).where("seq_id <= 1200").cache()
    h = init_hmm(["w0", "w1", "w2"], ["A", "B"], how="random", seed=5)
    h, log = sentence_em.sentence_em(s, h, 12, prior=0.0001)
    scores = [r["loglik"] for r in log]
    assert all(b >= a - 1e-6 for a, b in zip(scores, scores[1:], strict=False))
    gold = s.select("seq_id", F.posexplode("tags").alias("pos", "tag"))
    got = sentence_em.tag(s, h, "posterior").join(gold.withColumnRenamed("tag", "gold"), ["seq_id", "pos"]).toPandas()
    found, true = (got.tag == "B").to_numpy().astype(int), (got.gold == "B").to_numpy().astype(int)
    assert (best_permutation(found, true, 2)[found] == true).mean() > 0.55


def test_distribution_training_is_close_to_sentences(spark, sf):
    s = corpus.lineitem(spark, sf)
    c = workloads.compare(spark, s, ["A", "B"], 5, 3, 5)
    rows = s.select(F.col("l_orderkey").alias("seq_id"), "words")
    em, vem = (measures.heldout_loglik(rows, c[k]).first().per_word for k in ("em", "vem"))
    assert vem <= em + 0.02 and vem > em - 0.15
    assert c["tokens"] / c["ngrams"] > 4


def test_training_on_text_scores_all_held_out_words(spark, tmp_path):
    texts = [f"The {a} {b} sees word{i} in 12 towns. A {b} runs" for i, (a, b) in enumerate(itertools.product(("old", "new", "red"), ("Man", "Dog", "Cat", "houses")))] * 2
    spark.createDataFrame([(i, "en", t) for i, t in enumerate(texts)], "doc_id long, lang string, text string").write.parquet(str(tmp_path / "documents.parquet"))
    s = corpus.documents(spark, str(tmp_path))
    train, held = corpus.split(s, 0.1)
    words = [w for r in held.collect() for w in r.words]
    known = {w for r in train.collect() for w in r.words}
    assert words and set(words) - known
    log = workloads.train_text(spark, str(tmp_path), 2, iters=1)
    assert [r["method"] for r in log] == ["sentences", "distribution"]
    assert all(r["words"] == r["total"] == len(words) and np.isfinite(r["per_word"]) and r["correct"] > 0 for r in log)
    assert {f"training_documents_{c}" for c in (3, 10, 20)} <= set(registry.queries())


def test_sums_follow_the_words_at_hand(spark):
    """A task sends rows of the words that it met, not of the whole vocabulary, and the sums are those of plain adding."""
    rng = np.random.default_rng(3)
    y, want = np.zeros((50_000, 3)), np.zeros((50_000, 3))
    at, rows = rng.integers(0, 50_000, 400) // 1000 * 1000, rng.random((400, 3))
    sentence_em.add_rows(y, at, rows)
    np.add.at(want, at, rows)
    assert np.allclose(y, want)
    batches = list(sentence_em.sent([(-1, np.zeros((1, 1))), *((i, y[i : i + 4096]) for i in range(0, 50_000, 4096))]))
    assert sum(b.nbytes for b in batches) < 50 * (3 * 8 + 8 + 64)
    parts = spark.createDataFrame([(int(k), bytes(v)) for b in batches for k, v in zip(b.column("key").to_pylist(), b.column("sums").to_pylist(), strict=True)] * 2, "key long, sums binary")
    for r in sentence_em.add_up_rows(parts, lambda key: (1, 1) if key < 0 else (min(4096, 50_000 - key), 3)).collect():
        got = np.frombuffer(r.sums).reshape(-1, 3) if r.key >= 0 else np.frombuffer(r.sums)
        assert np.allclose(got, 2 * y[r.key : r.key + 4096] if r.key >= 0 else 0)


def _texts(spark, tmp_path):
    texts = [f"The {a} {b} sees word{i} in {i % 7} towns. A {b} runs by place{i // 2}" for i, (a, b) in enumerate(itertools.product([f"old{x}" for x in range(20)], [f"Man{x}" for x in range(30)]))]
    spark.createDataFrame([(i, "en", t) for i, t in enumerate(texts)], "doc_id long, lang string, text string").write.parquet(str(tmp_path / "documents.parquet"))
    return str(tmp_path)


def test_training_on_text_brings_no_word_or_state_to_the_driver(spark, tmp_path, monkeypatch):
    """What the driver collects or broadcasts stays the same size however many words there are."""
    d = _texts(spark, tmp_path)
    words = corpus.documents(spark, d).select(F.explode("words").alias("w")).distinct().count()
    frame, context, seen = type(spark.range(0)), type(spark.sparkContext), []

    def counting(own):
        def run(self, *args, **more):
            got = own(self, *args, **more)
            rows = got if hasattr(got, "__len__") else list(got)
            seen.append(len(rows))
            return rows if rows is got else iter(rows)

        return run

    def broadcasting(self, value, own=context.broadcast):
        seen.extend(np.size(x) if isinstance(x, np.ndarray) else len(x) for x in (value if isinstance(value, tuple) else (value,)) if hasattr(x, "__len__"))
        return own(self, value)

    for name in ("collect", "toPandas", "toLocalIterator"):
        monkeypatch.setattr(frame, name, counting(getattr(frame, name)))
    monkeypatch.setattr(context, "broadcast", broadcasting)
    log = workloads.train_text(spark, d, 2, iters=2)
    assert len(log) == 4 and words > 700
    assert max(seen) < words / 2


def test_models_as_tables_train_as_arrays_do(spark, tmp_path):
    s = workloads.tagged_sentences(spark, _texts(spark, tmp_path))
    train, held = corpus.split(s, 0.1)
    pairs = train.select("seq_id", F.posexplode(F.arrays_zip("words", "tags")).alias("pos", "x")).select("seq_id", "pos", F.col("x.words").alias("word"), F.col("x.tags").alias("tag"))
    tags, dictionary = sorted(r.tag for r in pairs.select("tag").distinct().collect()), tag_dictionary(pairs)
    lm = workloads.language_model(train, 4, 2)
    r = replicated.replicate(lm, len(tags))
    h = init_hmm([*r.words, corpus.UNKNOWN], tags, {x.word: list(x.tags) for x in dictionary.collect()})
    m = parted.init_model(lm.arcs.where("word <> '</s>'"), tags, dictionary)

    def same(model, hmm, at=1e-9):
        got = {x.key: np.array(x.e) / model.norm for x in model.emis.where("key >= 0").collect()}
        assert len(got) == len(hmm.words) and np.allclose([got[j] for j in range(len(got))], hmm.emis.T, rtol=at, atol=1e-15) and np.allclose(model.trans, hmm.trans, rtol=at)

    same(m, h)
    assert [x.word for x in m.words.orderBy("wid").collect()] == r.words
    n = train.count()
    one, log = sentence_em.sentence_em(train, h, 2)
    two, got = parted.sentence_em(parted.pack_sentences(train, m, 300), m, 2)
    same(two, one)
    assert all(a[k] == pytest.approx(b[k]) for a, b in zip(log, got, strict=True) for k in ("loglik", "map"))
    both = parted.read(parted.pack_sentences(held, m, 300), two).toPandas().set_index("seq_id")
    fit = sentence_em.loglik(held, one).toPandas().set_index("seq_id")
    assert len(both) == len(fit) and np.allclose(both.loglik, fit.loglik.loc[both.index])
    tagged = sentence_em.tag(held, one).groupBy("seq_id").agg(F.sort_array(F.collect_list(F.struct("pos", "tag"))).alias("x")).select("seq_id", "x.tag").toPandas().set_index("seq_id")
    assert all(list(a) == list(b) for a, b in zip(both.tags, tagged.tag.loc[both.index], strict=True))
    one, log = replicated.variational_em(r, h, n, 2)
    machine = parted.pack_arcs(lm, m, 200)
    assert machine.parts.rows.count() > 3
    two, got = parted.variational_em(machine, m, n, 2)
    same(two, one)
    assert all(a[k] == pytest.approx(b[k]) for a, b in zip(log, got, strict=True) for k in ("bound", "transition", "emission", "entropy", "map"))
