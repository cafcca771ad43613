"""Every registered query with SQL gives the same rows as an independent engine on the smallest tables."""

import os
from collections import Counter

import duckdb
import numpy as np
import pandas as pd
import pytest

import __spark_entry__ as entry_module
from disttrain.operators import compact, distributed, replicated, semiring
from disttrain.operators.hmm import init_hmm
from disttrain.plans import methods, registry
from disttrain.sources import corpus
from disttrain.sources.storage import settle
from disttrain.streaming import bigrams

#: Text at other orders and cutoffs repeats queries that are compared on symbols; the orders of text have a test of their own.
REPEATS = ("_order5", "_documents_3", "_documents_20", "usage_documents", "states_documents", "arcs_documents")
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module", autouse=True)
def shared_models():
    """Language models and first steps that many queries begin with are made once."""

    def once(make):
        made = {}

        def get(spark, *args):
            if args not in made:
                made[args] = make(spark, *args)
            return made[args]

        return get

    with pytest.MonkeyPatch.context() as patch:
        patch.setattr(methods, "_lm", once(methods._lm))
        patch.setattr(methods, "_fixed_tables", once(methods._fixed_tables))
        patch.setattr(methods, "_one_step", once(lambda spark, d, own=methods._one_step: settle(own(spark, d))))
        yield


@pytest.fixture(scope="module")
def db(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", [n for n in sorted(registry.oracle_sql()) if not n.endswith(REPEATS)])
def test_same_rows(spark, sf, db, name):
    df = registry.queries()[name](spark, sf)
    cols = sorted(df.columns)
    want = db.sql(registry.oracle_sql()[name])
    assert sorted(want.columns) == cols
    at = [want.columns.index(c) for c in cols]
    key = lambda r: tuple((v is None, str(v)) for v in r)
    got = sorted((tuple(r) for r in df.select(*cols).collect()), key=key)
    assert got == sorted((tuple(r[i] for i in at) for r in want.fetchall()), key=key)


def test_entry(spark):
    rows = entry_module.entry(spark).collect()
    assert [r.iteration for r in rows] == [0, 1, 2, 3, 4] and rows[-1].bound > rows[0].bound


def test_stream_counts_equal_table_counts(spark, sf, tmp_path):
    stream = bigrams.event_stream(spark, f"{sf}/events.parquet")
    got = bigrams.run_to_files(bigrams.symbol_counts(stream, "1 day"), str(tmp_path / "o"))
    want = bigrams.symbol_counts(spark.read.parquet(f"{sf}/events.parquet"), "1 day")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    assert bigrams.session_counts(spark.read.parquet(f"{sf}/events.parquet")).agg({"cnt": "sum"}).first()[0] == 1000


def test_stream_bigrams_come_in_order(spark, sf, tmp_path):
    """Events dealt to files out of order, by less than the watermark's delay: pairs are those of the table, up to the last watermark."""
    events = spark.read.parquet(f"{sf}/events.parquet").orderBy("ts", "event_id").toPandas()
    folder = tmp_path / "in"
    folder.mkdir()
    # Neighbours swap files: every second event comes a batch late.
    for i in range(0, len(events), 100):
        rows = pd.concat([events.iloc[i : i + 100 : 2], events.iloc[max(0, i - 99) : i : 2]])
        spark.createDataFrame(rows).coalesce(1).write.parquet(str(tmp_path / f"p{i:05d}"))
        part = next((tmp_path / f"p{i:05d}").glob("part-*.parquet"))
        part.rename(folder / f"f{i:05d}.parquet")
        os.utime(folder / f"f{i:05d}.parquet", (1_700_000_000 + i, 1_700_000_000 + i))
    span = (events["ts"].max() - events["ts"].min()).total_seconds()
    stream = bigrams.bigrams_stream(bigrams.event_stream(spark, str(folder), files=1), late=f"{int(span / 3)} seconds")
    got = bigrams.run_to_files(stream, str(tmp_path / "o"), "append").collect()
    order = {}
    for r in events.itertuples():
        order.setdefault(r.user_id, []).append((r.ts, r.event_type))
    want = {(u, str(b[0]), a[1], b[1]) for u, xs in order.items() for a, b in zip(xs, xs[1:], strict=False)}
    seen = {(r.user_id, str(pd.Timestamp(r.ts)), r.prev, r.next) for r in got}
    assert seen <= want and len(seen) == len(got) > len(want) / 3


def test_objectives_are_ordered(spark, sf):
    value = {r.objective: r.value for r in registry.queries()["objective_values"](spark, sf).collect()}
    assert value["log_of_expectation"] >= value["expectation_of_log"] > value["one_tag_bound"]
    assert value["matched_bound"] == pytest.approx(value["expectation_of_log"], abs=1e-5)


def test_objectives_take_all_conversations(spark, tmp_path):
    """400 conversations of two kinds, the second kind last by id."""
    rows = [(i, 0, "user", "a" * (4 if i < 250 else 70)) for i in range(400)] + [(i, 1, "assistant", "b" * 9) for i in range(400)]
    spark.createDataFrame(rows, "conv_id long, turn int, role string, text string").write.parquet(str(tmp_path / "conversations.parquet"))
    value = {r.objective: r.value for r in registry.queries()["objective_values"](spark, str(tmp_path)).collect()}
    assert value["matched_bound"] == pytest.approx(value["expectation_of_log"], abs=1e-5)
    hmm = methods._roles_start(spark, str(tmp_path))
    seqs = [list(r.words) for r in corpus.roles(spark, str(tmp_path)).select("words").collect()]
    assert len(seqs) == 400
    assert value["log_of_expectation"] == pytest.approx(semiring.log_expected_likelihood(compact.union_machine(seqs, hmm.words), hmm), abs=1e-5)
    with pytest.raises(ValueError):
        methods._objectives(spark, str(tmp_path), most_symbols=3)


def test_exact_objectives_stay_on_executors(spark, sf, tmp_path, monkeypatch):
    """The union of all sequences, whose value is the same, is never built on the driver; probabilities below the least double count."""
    hmm = methods._fixed(methods._event_words(spark, sf))
    rows = corpus.dedup_sentences(corpus.events(spark, sf)).collect()
    want = semiring.log_expected_likelihood(compact.union_machine([list(r.words) for r in rows], hmm.words, [r.mult for r in rows]), hmm)
    monkeypatch.setattr(compact, "union_machine", None)
    value = {r.objective: r.value for r in registry.queries()["exact_objectives_events"](spark, sf).collect()}
    assert value["log_of_expectation"] == pytest.approx(want, abs=1e-4)
    rows = [(i, i, user, "abc"[i % 3]) for user in range(2) for i in range(1500)]
    spark.createDataFrame(rows, "event_id long, ts long, user_id long, event_type string").write.parquet(str(tmp_path / "events.parquet"))
    value = {r.objective: r.value for r in registry.queries()["exact_objectives_events"](spark, str(tmp_path)).collect()}
    assert value["log_of_expectation"] == value["expectation_of_log"] < -1000


def test_merged_domains_train_on_tables(spark, tmp_path, monkeypatch):
    """Three domains with words of their own: no state comes to the driver, and the bounds are those of the array kernels from the same start."""
    rows = {"documents": ("doc_id", "text", "a b c. b c d a! a c"), "pages": ("page_id", "html", "<p>b a c e</p><b>a b</b>"), "conversations": ("conv_id", "text", "c a. f b a")}
    for table, (key, column, text) in rows.items():
        spark.createDataFrame([(i, text) for i in range(3)], f"{key} long, {column} string").write.parquet(str(tmp_path / f"{table}.parquet"))
    kept, own = [], distributed.variational_em
    monkeypatch.setattr(distributed, "variational_em", lambda lm, *args, **more: kept.append(lm) or own(lm, *args, **more))
    monkeypatch.setattr(replicated, "replicate", None)
    got = [r.bound for r in registry.queries()["vem_merged_domains"](spark, str(tmp_path)).orderBy("iteration").collect()]
    m = compact.collect(kept[0])
    assert m.words == list("abcdef")
    hmm = init_hmm(m.words, ["A", "B", "C"])
    start = {r.word: r.e for r in distributed.dictionary_emissions(kept[0].arcs.where("dest is not null"), hmm.tags, None).collect()}
    hmm.emis = np.array([start[w] for w in m.words]).T
    hmm.emis /= hmm.emis.sum(axis=1, keepdims=True)
    sentences = 3 * (2 * 3 + 2 + 2)
    assert float(kept[0].visits.where("hist = '<s>'").first().visits) == sentences
    assert got == pytest.approx([r["bound"] for r in compact.variational_em(m, hmm, sentences, 3)[2]], abs=1e-4)


def test_text_has_all_orders(spark, tmp_path):
    """Counts, kept grams and states of text up to five words, against plain counting."""
    texts = ["a b c d e f. a b c d e", "x a b c d e f!"] * 10
    spark.createDataFrame([(i, "en", "s", t) for i, t in enumerate(texts)], "doc_id long, lang string, source string, text string").write.parquet(str(tmp_path / "documents.parquet"))
    sentences = [["<s>", *p.split(), "</s>"] for t in texts for p in t.replace("!", "").split(".")]
    want = Counter((n, " ".join(s[i : i + n])) for s in sentences for n in range(1, 6) for i in range(len(s) - n + 1))
    run = lambda name: registry.queries()[name](spark, str(tmp_path)).collect()
    assert {(r.n, r.gram): r.cnt for r in run("ngram_counts_documents_order5")} == want
    kept = {k: c for k, c in want.items() if k[0] <= 2 or c >= 20}
    assert {(r.n, r.gram): r.cnt for r in run("ngram_pruned_documents_20_order5")} == kept
    held = {(g.rsplit(" ", 1)[0], n - 1) for (n, g), c in want.items() if 2 <= n and (n == 2 or c >= 10)}
    assert {(r.hist, r.len) for r in run("lm_states_documents_order5")} == held and max(n for _, n in held) == 4
    assert {r.n: r.ngrams for r in run("compression_orders_documents_order5")} == Counter(n for (n, _), c in want.items() if n <= 2 or c >= 10)


def test_perplexity_is_of_held_out_events(spark, sf):
    events = corpus.events(spark, sf)
    held = corpus.split(events, 0.5)[1]
    want = held.selectExpr("sum(size(words) + 1) as n").first().n
    assert 0 < want < events.selectExpr("sum(size(words) + 1) as n").first().n
    assert registry.queries()["lm_perplexity_residual"](spark, sf).first().words == want


def test_crossover_trains_on_one_side(spark, sf):
    train = corpus.split(corpus.lineitem(spark, sf), 0.1)[0]
    items = {r.method: r.items for r in registry.queries()["crossover_lineitem"](spark, sf).collect()}
    assert items["sentences"] == train.selectExpr("sum(size(words)) as n").first().n
