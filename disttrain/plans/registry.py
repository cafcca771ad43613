"""Named queries: one for each method, variant, baseline, measure and workload, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import automaton, compact, decode, distributed, measures, ngrams, replicated, sentence_em
from ..operators.hmm import tag_dictionary
from ..operators.lm import estimate_backoff, states, usage
from ..sources import corpus
from ..sources.storage import load, settle
from ..streaming import bigrams
from . import methods, sql, workloads

Query = Callable[[SparkSession, str], DataFrame]
_TAGS = ["A", "B", "C"]


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Training log of variational EM on the n-gram distribution of the events."""
    return _log(spark, workloads.train_events(spark, sf_dir))


def _log(spark: SparkSession, log: list[dict]) -> DataFrame:
    return spark.createDataFrame([(r["iteration"], *(round(float(r[c]), 6) for c in ("bound", "transition", "emission", "entropy"))) for r in log], "iteration int, bound double, transition double, emission double, entropy double")


def _counts(name: str, order: int) -> Query:
    return lambda spark, d: ngrams.count_ngrams(corpus.CORPORA[name](spark, d), order)


def _kept(name: str, order: int, cutoff: int) -> Query:
    return lambda spark, d: ngrams.prune_by_count(ngrams.count_ngrams(corpus.CORPORA[name](spark, d), order), cutoff)


def _sentence_stats(spark, d):
    docs = corpus.sentences(load(spark, d, "documents"), keep=("lang",))
    return docs.groupBy("lang").agg(F.count("*").alias("n_sent"), F.sum(F.size("words")).alias("n_tok"), F.max(F.size("words")).alias("max_len"))


def _vocab_top(spark, d):
    return corpus.vocab(corpus.documents(spark, d)).where("wid < 200")


def _lm(name: str, order: int, cutoff: int, estimator: str = "residual"):
    def build(spark, d):
        g = settle(_kept(name, order, cutoff)(spark, d))
        return estimate_backoff(g, estimator, order)

    return build


def _weights(estimator: str) -> Query:
    return lambda spark, d: _lm("events", 3, 3, estimator)(spark, d).arcs.select("hist", "word", F.round("k", 6).alias("k"))


def _arcs(name: str, order: int, cutoff: int) -> Query:
    return lambda spark, d: _lm(name, order, cutoff)(spark, d).arcs.select("hist", "word", "dest", F.col("use").cast("long").alias("use"))


def _visits(name: str, order: int, cutoff: int) -> Query:
    return lambda spark, d: _lm(name, order, cutoff)(spark, d).visits.select("hist", "len", F.col("visits").cast("long").alias("visits"), F.col("flow").cast("long").alias("flow"))


def _swept_mass(spark, d):
    alpha, _, _ = automaton.forward_mass(_lm("lineitem", 3, 3)(spark, d), tol=1e-7)
    return alpha.select("hist", F.round("alpha", 4).alias("alpha"))


def _compression(spark, d):
    s = corpus.sentences(load(spark, d, "documents"), keep=("lang", "source"))
    words = s.rollup("lang", "source").agg(F.sum(F.size("words")).alias("words"), F.count("*").alias("sentences"))
    return words.select(F.coalesce("lang", F.lit("*")).alias("lang"), F.coalesce("source", F.lit("*")).alias("source"), "words", "sentences")


def _compression_events(spark, d):
    s = corpus.events(spark, d)
    return measures.compression(s, _kept("events", 5, 3)(spark, d)).select("words", "ngrams", F.round("ratio", 6).alias("ratio"))


def _dictionary_text(spark, d):
    return tag_dictionary(workloads.gold_text(spark, d)).select("word", F.array_join("tags", " ").alias("tags"), "cnt")


def _dictionary_roles(spark, d):
    return workloads.roles_dictionary(spark, d).select("word", F.array_join("tags", " ").alias("tags"), "cnt")


def _gold_counts(spark, d):
    return workloads.gold_text(spark, d).groupBy("tag").agg(F.count("*").alias("cnt"))


def _majority_accuracy(spark, d):
    gold = settle(workloads.gold_text(spark, d))
    best = decode.majority_tags(gold).withColumnRenamed("tag", "best")
    return gold.join(best, "word").agg(F.sum(F.when(F.col("tag") == F.col("best"), 1).otherwise(0)).cast("long").alias("correct"), F.count("*").alias("total"))


def _ambiguity(spark, d):
    kinds = workloads.gold_text(spark, d).groupBy("word").agg(F.countDistinct("tag").alias("kinds"), F.count("*").alias("c"))
    return kinds.groupBy("kinds").agg(F.count("*").alias("types"), F.sum("c").alias("tokens"))


def _overlap(spark, d):
    """Benchmark passages whose 5-word runs documents share: an equi-join on the runs, counted per pair."""

    def runs(table, key):
        w = load(spark, d, table).select(key, F.regexp_extract_all(F.lower("text"), F.lit(r"[\p{L}\p{N}]+"), F.lit(0)).alias("w"))
        return w.where("size(w) >= 5").select(key, F.explode(F.array_distinct(F.expr("transform(sequence(1, size(w) - 4), i -> array_join(slice(w, i, 5), ' '))"))).alias("run"))

    return runs("documents", "doc_id").join(runs("benchmark", "item_id"), "run").groupBy("doc_id", "item_id").agg(F.count("*").alias("shared"))


def _merged(spark, d):
    talk = corpus.sentences(load(spark, d, "conversations"), key="conv_id")
    return ngrams.merge_ngrams([(ngrams.count_ngrams(corpus.documents(spark, d), 3), 2), (ngrams.count_ngrams(corpus.pages(spark, d), 3), 1), (ngrams.count_ngrams(talk, 3), 1)])


def _quality(spark, d):
    """Documents and mean bigram surprise by quality and toxicity label."""
    s = corpus.sentences(load(spark, d, "documents"))
    g = settle(ngrams.count_ngrams(s, 2))
    pair = g.where("n = 2").select(F.col("gram"), "cnt", ngrams.history().alias("h"))
    one = g.where("n = 1").select(F.col("gram").alias("h"), F.col("cnt").alias("c"))
    cost = pair.join(one, "h").select("gram", (-F.log(F.col("cnt") / F.col("c"))).alias("cost"))
    runs = ngrams_of(s).join(cost, "gram").groupBy("doc").agg(F.sum("cost").alias("cost"), F.count("*").alias("n"))
    return runs.join(load(spark, d, "labels").select(F.col("doc_id").alias("doc"), "quality", "toxic"), "doc").groupBy("quality", "toxic").agg(F.count("*").alias("docs"), F.round(F.sum("cost") / F.sum("n"), 4).alias("surprise"))


def ngrams_of(s: DataFrame) -> DataFrame:
    w = s.select("doc", F.concat(F.array(F.lit(corpus.START)), "words", F.array(F.lit(corpus.STOP))).alias("w"))
    return w.select("doc", F.explode(F.expr("transform(sequence(1, size(w) - 1), i -> array_join(slice(w, i, 2), ' '))")).alias("gram"))


def _with_ids(s: DataFrame, key: str) -> DataFrame:
    return s.select(F.col(key).cast("long").alias("seq_id"), "words", "mult")


def _roles_em(hard: bool):
    def run(spark, d):
        s = _with_ids(corpus.roles(spark, d), "conv_id")
        pairs = workloads.role_pairs(spark, d)
        words = sorted(r.word for r in pairs.select("word").distinct().collect())
        tags = sorted(r.tag for r in pairs.select("tag").distinct().collect())
        hmm = workloads.start_model(words, tags, workloads.roles_dictionary(spark, d))
        hmm, log = sentence_em.sentence_em(s, hmm, 5, hard=hard)
        return s, hmm, log, pairs

    return run


def _em_trace(hard: bool) -> Query:
    def run(spark, d):
        return spark.createDataFrame([(r["iteration"], round(float(r["loglik"]), 4)) for r in _roles_em(hard)(spark, d)[2]], "iteration int, loglik double")

    return run


def _decoded(how: str) -> Query:
    def run(spark, d):
        s, hmm, _, _ = _roles_em(False)(spark, d)
        return sentence_em.tag(s, hmm, how)

    return run


def _accuracy(spark, d):
    s, hmm, _, gold = _roles_em(False)(spark, d)
    rows = [measures.tag_accuracy(sentence_em.tag(s, hmm, how), gold).select(F.lit(how).alias("method"), "correct", "total") for how in ("viterbi", "posterior")]
    r = replicated.replicate(workloads.language_model(s, 3, 2), len(hmm.tags))
    start = workloads.start_model(r.words, hmm.tags, workloads.roles_dictionary(spark, d))
    vem, _ = replicated.variational_em(r, start, s.count(), 5)
    rows.append(measures.tag_accuracy(sentence_em.tag(s, vem), gold).select(F.lit("distribution").alias("method"), "correct", "total"))
    return rows[0].unionByName(rows[1]).unionByName(rows[2])


def _machine_query(train) -> Query:
    def run(spark, d):
        lm = workloads.language_model(corpus.events(spark, d), 3, 3)
        m = compact.collect(lm)
        sentences = float(lm.visits.where(F.col("hist") == corpus.START).first().visits)
        return _log(spark, train(m, workloads.start_model(m.words, _TAGS), sentences))

    return run


def _vem_tables(spark, d):
    return flagship(spark, d)


def _vem_counts(spark, d):
    """Expected word and tag counts after one iteration, by word and tag."""
    lm = workloads.language_model(corpus.events(spark, d), 3, 3)
    n = lm.visits.where(F.col("hist") == corpus.START).first().visits
    phi = distributed.variational_em(lm, _TAGS, n, iters=1)[2]
    flat = phi.select("word", "mass", F.posexplode("phi").alias("t", "p"))
    return flat.groupBy("word", "t").agg(F.round(n * F.sum(F.col("mass") * F.col("p")), 3).alias("expected"))


def _vem_words(spark, d):
    """Words' expected counts under the automaton: training leaves them as they were."""
    lm = workloads.language_model(corpus.events(spark, d), 3, 3)
    n = lm.visits.where(F.col("hist") == corpus.START).first().visits
    phi = distributed.variational_em(lm, _TAGS, n, iters=1)[2]
    total = F.expr("aggregate(phi, 0D, (a, x) -> a + x)")
    return phi.groupBy("word").agg(F.round(n * F.sum(F.col("mass") * total)).cast("long").alias("cnt"))


def _fast(spark, d):
    s = _with_ids(corpus.events(spark, d), "user_id")
    lm = workloads.language_model(s, 3, 3)
    n = lm.visits.where(F.col("hist") == corpus.START).first().visits
    phi = distributed.variational_em(lm, _TAGS, n, iters=3)[2]
    return decode.fast_tag(s, phi, _TAGS, 3)


def _perplexity(estimator: str) -> Query:
    def run(spark, d):
        # Half of the users: the smallest table has few.
        train, held = corpus.split(corpus.events(spark, d), 0.5)
        lm = workloads.language_model(train, 3, 3, estimator)
        out = measures.lm_perplexity(lm, _with_ids(held, "user_id"))
        return out.select("words", "unseen", F.round("perplexity", 4).alias("perplexity"))

    return run


def _ablate_orders(spark, d):
    rows = []
    g = settle(ngrams.count_ngrams(corpus.events(spark, d), 5))
    for order in (2, 3, 4, 5):
        for cutoff in (1, 3, 10):
            kept = ngrams.prune_by_count(ngrams.restrict_order(g, order), cutoff)
            rows.append(kept.agg(F.lit(order).alias("max_n"), F.lit(cutoff).alias("cutoff"), F.count("*").alias("ngrams")))
    out = rows[0]
    for r in rows[1:]:
        out = out.unionByName(r)
    return out


def _entropy(spark, d):
    return ngrams.prune_by_entropy(settle(_counts("events", 3)(spark, d)), 1e-4)


def _levelwise(spark, d):
    return ngrams.count_ngrams_levelwise(corpus.events(spark, d), 5, 3)


def _top_grams(spark, d):
    top = workloads.top_rows(_counts("events", 3)(spark, d), ["n"], [F.desc("cnt"), F.col("gram")], 10)
    return top.select("n", "gram", "cnt", F.col("r").cast("int").alias("r"))


def _bigrams(spark, d):
    return bigrams.bigrams_batch(load(spark, d, "events"))


def _tree(spark, d):
    return automaton.prefix_tree(corpus.orders(spark, d)).select("src", "word", F.round("k", 6).alias("k"))


def _crossover(spark, d):
    """Sizes and held-out likelihood on the compressible corpus; a tenth of the kinds of sequences is held out."""
    train, held = corpus.split(corpus.lineitem(spark, d), 0.1)
    c = workloads.compare(spark, train, _TAGS, 5, 3, 3, unknown=True)
    em, vem = (measures.heldout_loglik(_with_ids(held, "l_orderkey"), c[k]).first() for k in ("em", "vem"))
    return spark.createDataFrame([("sentences", int(c["tokens"]), round(em.per_word, 3)), ("distribution", int(c["ngrams"]), round(vem.per_word, 3))], "method string, items long, per_word double")


def _train_text(cutoff: int) -> Query:
    def run(spark, d):
        log = workloads.train_text(spark, d, cutoff)
        rows = [(r["method"], r["iteration"], int(r["train_words"]), int(r["ngrams"]), int(r["words"]), round(float(r["per_word"]), 4), int(r["correct"]), int(r["total"]), int(r["open_correct"]), int(r["open_total"])) for r in log]
        return spark.createDataFrame(rows, "method string, iteration int, train_words long, ngrams long, words long, per_word double, correct long, total long, open_correct long, open_total long")

    return run


def _planted(spark, d):
    return workloads.planted(spark, d).select(F.explode(F.arrays_zip("words", "tags")).alias("x")).groupBy(F.col("x.words").alias("word"), F.col("x.tags").alias("tag")).agg(F.count("*").alias("cnt"))


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {
        "sentence_stats": _sentence_stats,
        "vocab_top": _vocab_top,
        "ngram_levelwise_events": _levelwise,
        "ngram_entropy_pruned_events": _entropy,
        "ngram_top_events": _top_grams,
        "lm_backoff_mass": lambda spark, d: _visits("events", 3, 3)(spark, d).where("flow > 0").select("hist", F.col("flow").alias("phi_num"), F.col("visits").alias("phi_den")),
        "forward_mass_closed": lambda spark, d: automaton.closed_forward_mass(_lm("events", 3, 3)(spark, d)).select("hist", F.round("alpha", 4).alias("alpha")),
        "forward_mass_sweeps": _swept_mass,
        "prefix_tree_orders": _tree,
        "words_by_lang_source": _compression,
        "compression_events": _compression_events,
        "ablation_orders_cutoffs": _ablate_orders,
        "tag_dictionary_text": _dictionary_text,
        "tag_dictionary_roles": _dictionary_roles,
        "gold_tag_counts": _gold_counts,
        "ambiguity_report": _ambiguity,
        "majority_tag_accuracy": _majority_accuracy,
        "benchmark_overlap": _overlap,
        "merged_domain_ngrams": _merged,
        "lm_quality_join": _quality,
        "bigrams_by_day_events": _bigrams,
        "planted_counts": _planted,
        "em_trace_roles": _em_trace(False),
        "hard_em_trace_roles": _em_trace(True),
        "viterbi_roles": _decoded("viterbi"),
        "posterior_roles": _decoded("posterior"),
        "tag_accuracy_roles": _accuracy,
        "vem_bound_trace": _vem_tables,
        "vem_expected_counts": _vem_counts,
        "vem_word_counts": _vem_words,
        "vem_compact_trace": _machine_query(lambda m, h, n: compact.variational_em(m, h, n, 5)[2]),
        "vem_guarded_trace": _machine_query(lambda m, h, n: compact.variational_em(m, h, n, 5, guard=True)[2]),
        "vem_hard_trace": _machine_query(lambda m, h, n: compact.variational_em(m, h, n, 5, max_tags=1)[2]),
        "vem_two_tags_trace": _machine_query(lambda m, h, n: compact.variational_em(m, h, n, 5, max_tags=2)[2]),
        "gradient_softmax_trace": _machine_query(lambda m, h, n: compact.gradient_ascent(m, h, n, 5)[2]),
        "gradient_projected_trace": _machine_query(lambda m, h, n: compact.gradient_ascent(m, h, n, 5, how="projected")[2]),
        "fast_tag_events": _fast,
        "crossover_lineitem": _crossover,
    }
    for name, order, cuts in (("documents", 3, (3, 10, 20)), ("events", 5, (3, 10)), ("lineitem", 5, (3, 20)), ("orders", 5, (3,))):
        out[f"ngram_counts_{name}"] = _counts(name, order)
        for c in cuts:
            out[f"ngram_pruned_{name}_{c}"] = _kept(name, order, c)
    for name, order, cutoff in (("events", 5, 3), ("lineitem", 4, 3), ("orders", 3, 3), ("documents", 3, 10)):
        out[f"ngram_usage_{name}"] = lambda spark, d, a=name, o=order, c=cutoff: usage(settle(_kept(a, o, c)(spark, d))).select("gram", F.col("use").cast("long").alias("use"))
        out[f"lm_states_{name}"] = _visits(name, order, cutoff)
        out[f"lm_arcs_{name}"] = _arcs(name, order, cutoff)
    for c in sorted(workloads.CUTOFFS.values()):
        out[f"training_documents_{c}"] = _train_text(c)
    # Text at the order of the reference; the queries of documents above stay at order 3, as their SQL does.
    out["ngram_counts_documents_order5"] = _counts("documents", 5)
    for c in (3, 10, 20):
        out[f"ngram_pruned_documents_{c}_order5"] = _kept("documents", 5, c)
    out["ngram_usage_documents_order5"] = lambda spark, d: usage(settle(_kept("documents", 5, 10)(spark, d))).select("gram", F.col("use").cast("long").alias("use"))
    out["lm_states_documents_order5"] = _visits("documents", 5, 10)
    out["lm_arcs_documents_order5"] = _arcs("documents", 5, 10)
    for e in ("residual", "leftover", "absolute", "witten_bell"):
        out[f"lm_weights_{e}"] = _weights(e)
        out[f"lm_perplexity_{e}"] = _perplexity(e)
    return out | methods.queries()


def oracle_sql() -> dict[str, str]:
    flow = sql.visits("events", 3, 3)
    u = lambda salt, i: f"(((k * 48271 + ({i} * 7 + {salt}) * 16807) * 69621) % 2147483647) / 2147483647.0::double"
    turn = "case when t{0} = 'A' then case when {1} < 0.75 then 'A' else 'B' end else case when {1} < 0.6667 then 'B' else 'A' end end"
    places = "select *, case when " + u(1, 0) + " < 0.5 then 'A' else 'B' end as t0 from (select o_orderkey as k from orders)"
    for i in range(1, 8):
        places = f"select *, {turn.format(i - 1, u(1, i))} as t{i} from ({places})"
    said = "case when t = 'A' then case when x < 0.7 then 'w0' when x < 0.9 then 'w1' else 'w2' end else case when x < 0.1 then 'w0' when x < 0.3 then 'w1' else 'w2' end end"
    planted = " union all ".join(f"select t{i} as t, {u(2, i)} as x from p" for i in range(8))
    out = {
        "planted_counts": f"with p as ({places}) select {said} as word, t as tag, count(*) as cnt from ({planted}) group by 1, 2",
        "ngram_entropy_pruned_events": f"""with {sql.grams('events', 3)}, tot as (select sum(cnt) as total from g where n = 1 and gram <> '<s>'),
            one as (select gram, cnt / total as p from g, tot where n = 1 and gram <> '<s>'),
            m0 as (select n, gram, cnt, array_to_string(string_split(gram, ' ')[:-2], ' ') as h, array_to_string(string_split(gram, ' ')[2:], ' ') as sfx from g where n >= 2),
            m1 as (select m0.*, x.cnt as ch, (m0.cnt - 0.5::double) / x.cnt as p from m0 join g x on x.gram = m0.h),
            m2 as (select m1.*, low.p as q from m1 join (select * from one union all select gram, p from m1) low on low.gram = m1.sfx),
            su as (select h, sum(p) as sp, sum(q) as sq from m2 group by 1),
            lo as (select n, gram, -(ch / total) * (p * (ln(q) + ln((1 - sp + p) / (1 - sq + q)) - ln(p)) + (ln((1 - sp + p) / (1 - sq + q)) - ln((1 - sp) / (1 - sq))) * (1 - sp)) as loss from m2 join su using (h), tot where n > 2)
            select n, gram, cnt from g where n <= 2 or gram in (select gram from lo where loss >= 1e-4)""",
        "sentence_stats": f"select lang, count(*) as n_sent, cast(sum(len(w)) as bigint) as n_tok, cast(max(len(w)) as integer) as max_len from ({sql.WORDS['documents']}) group by 1",
        "vocab_top": f"select word, cnt, cast(r as bigint) as wid from (select word, count(*) as cnt, row_number() over (order by count(*) desc, word) - 1 as r from (select unnest(w) as word from ({sql.WORDS['documents']})) group by 1) where r < 200",
        "ngram_levelwise_events": f"with {sql.kept('events', 5, 3)} select n, gram, cnt from g",
        "ngram_top_events": f"with {sql.grams('events', 3)} select n, gram, cnt, cast(r as integer) as r from (select *, row_number() over (partition by n order by cnt desc, gram) as r from g) where r <= 10",
        "lm_backoff_mass": f"with {flow} select hist, flow as phi_num, visits as phi_den from v where flow > 0",
        "forward_mass_closed": f"with {flow} select hist, round(visits / (select visits from v where hist = '<s>'), 4) as alpha from v",
        "forward_mass_sweeps": f"with {sql.visits('lineitem', 3, 3)} select hist, round(visits / (select visits from v where hist = '<s>'), 4) as alpha from v",
        "prefix_tree_orders": f"with p as (select list_concat(list_concat(['<s>'], w), ['</s>']) as w from ({sql.WORDS['orders']})), e as (select array_to_string(w[:i - 1], ' ') as src, w[i] as word, count(*) as c from (select w, unnest(range(2, len(w) + 1)) as i from p) group by 1, 2) select src, word, round(c / sum(c) over (partition by src), 6) as k from e",
        "words_by_lang_source": f"select coalesce(lang, '*') as lang, coalesce(source, '*') as source, cast(sum(len(w)) as bigint) as words, count(*) as sentences from ({sql.WORDS['documents']}) group by rollup (lang, source)",
        "compression_events": f"with {sql.kept('events', 5, 3)} select words, ngrams, round(words / ngrams, 6) as ratio from (select cast(sum(len(w)) as bigint) as words from ({sql.WORDS['events']})), (select count(*) as ngrams from g)",
        "ablation_orders_cutoffs": f"with {sql.grams('events', 5)}, o as (select unnest([2, 3, 4, 5]) as max_n), c as (select unnest([1, 3, 10]) as cutoff) select cast(max_n as integer) as max_n, cast(cutoff as integer) as cutoff, count(*) as ngrams from g, o, c where n <= max_n and (n <= 2 or cnt >= cutoff) group by 1, 2",
        "tag_dictionary_text": f"with {sql.GOLD} select word, array_to_string(list_sort(list(distinct tag)), ' ') as tags, count(*) as cnt from gold group by 1 having count(*) >= 5",
        "tag_dictionary_roles": f"with {sql.ROLES} select word, array_to_string(list_sort(list(distinct tag)), ' ') as tags, count(*) as cnt from r group by 1 having count(*) >= 5",
        "gold_tag_counts": f"with {sql.GOLD} select tag, count(*) as cnt from gold group by 1",
        "ambiguity_report": f"with {sql.GOLD} select kinds, count(*) as types, cast(sum(c) as bigint) as tokens from (select word, count(distinct tag) as kinds, count(*) as c from gold group by 1) group by 1",
        "majority_tag_accuracy": f"with {sql.GOLD}, m as (select word, arg_min(tag, {{'c': -c, 't': tag}}) as best from (select word, tag, count(*) as c from gold group by 1, 2) group by 1) select cast(sum(case when tag = best then 1 else 0 end) as bigint) as correct, count(*) as total from gold join m using (word)",
        "benchmark_overlap": r"with r as (select 'd' as k, doc_id as id, regexp_extract_all(lower(text), '[\p{L}\p{N}]+') as w from documents union all select 'b', item_id, regexp_extract_all(lower(text), '[\p{L}\p{N}]+') from benchmark), x as (select distinct k, id, array_to_string(w[i:i + 4], ' ') as run from (select k, id, w, unnest(range(1, len(w) - 3)) as i from r where len(w) >= 5)) select a.id as doc_id, b.id as item_id, count(*) as shared from x a join x b on a.run = b.run and a.k = 'd' and b.k = 'b' group by 1, 2",
        "merged_domain_ngrams": f"with {sql.grams('documents', 3, 'a')}, {sql.grams('pages', 3, 'b')}, " + sql.grams("documents", 3, "c").replace(sql.WORDS["documents"], sql.WORDS["documents"].replace("from documents)", "from (select conv_id as doc_id, null as lang, null as source, text from conversations))")) + " select n, gram, cast(sum(cnt) as bigint) as cnt from (select n, gram, 2 * cnt as cnt from a union all select * from b union all select * from c) group by 1, 2",
        "lm_quality_join": f"with {sql.grams('documents', 2)}, s as (select doc_id, list_concat(list_concat(['<s>'], w), ['</s>']) as w from ({sql.WORDS['documents']})), x as (select doc_id, array_to_string(w[i:i + 1], ' ') as gram from (select doc_id, w, unnest(range(1, len(w))) as i from s)), cost as (select p.gram, -ln(p.cnt / o.cnt) as cost from g p join g o on p.n = 2 and o.n = 1 and string_split(p.gram, ' ')[1] = o.gram), d as (select doc_id, sum(cost) as cost, count(*) as n from x join cost using (gram) group by 1) select quality, toxic, count(*) as docs, round(sum(cost) / sum(n), 4) as surprise from d join labels using (doc_id) group by 1, 2",
        "bigrams_by_day_events": "select strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M') as start, prev, next, count(*) as cnt from (select ts, event_type as next, lag(event_type) over (partition by user_id order by ts, event_id) as prev from events where event_type is not null) where prev is not null group by 1, 2, 3",
        "vem_word_counts": f"with {sql.grams('events', 1)} select gram as word, cnt from g where gram not in ('<s>', '</s>')",
    }
    for name, order, cuts in (("documents", 3, (3, 10, 20)), ("events", 5, (3, 10)), ("lineitem", 5, (3, 20)), ("orders", 5, (3,))):
        out[f"ngram_counts_{name}"] = f"with {sql.grams(name, order)} select n, gram, cnt from g"
        for c in cuts:
            out[f"ngram_pruned_{name}_{c}"] = f"with {sql.kept(name, order, c)} select n, gram, cnt from g"
    for name, order, cutoff in (("events", 5, 3), ("lineitem", 4, 3), ("orders", 3, 3), ("documents", 3, 10)):
        out[f"ngram_usage_{name}"] = f"with {sql.usage(name, order, cutoff)} select gram, cast(use as bigint) as use from u"
        out[f"lm_states_{name}"] = f"with {sql.visits(name, order, cutoff)} select hist, len, visits, flow from v"
        out[f"lm_arcs_{name}"] = f"with {sql.arcs(name, order, cutoff)} select hist, word, dest, cast(use as bigint) as use from a"
    out["ngram_counts_documents_order5"] = f"with {sql.grams('documents', 5)} select n, gram, cnt from g"
    for c in (3, 10, 20):
        out[f"ngram_pruned_documents_{c}_order5"] = f"with {sql.kept('documents', 5, c)} select n, gram, cnt from g"
    out["ngram_usage_documents_order5"] = f"with {sql.usage('documents', 5, 10)} select gram, cast(use as bigint) as use from u"
    out["lm_states_documents_order5"] = f"with {sql.visits('documents', 5, 10)} select hist, len, visits, flow from v"
    out["lm_arcs_documents_order5"] = f"with {sql.arcs('documents', 5, 10)} select hist, word, dest, cast(use as bigint) as use from a"
    for e in ("residual", "leftover", "absolute", "witten_bell"):
        out[f"lm_perplexity_{e}"] = f"with {sql.logprob('events_train', e, 'events_held')} select cast(sum(words) as bigint) as words, cast(sum(unseen) as bigint) as unseen, round(exp(-sum(logprob) / (sum(words) - sum(unseen))), 4) as perplexity from sc"
    kept = f"{sql.kept('events', 3, 3)}, h as (select n, cnt, array_to_string(string_split(gram, ' ')[:-2], ' ') as hist, string_split(gram, ' ')[-1] as word from g where n >= 2), t as (select gram as hist, cnt as total from g), f as (select hist, count(*) as kinds from h group by 1), one as (select '' as hist, gram as word, cnt / (select sum(cnt) from g where n = 1 and gram <> '<s>') as k from g where n = 1 and gram <> '<s>')"
    out["lm_weights_residual"] = f"with {flow} select a.hist, word, round(use / visits, 6) as k from a join v using (hist)"
    out["lm_weights_leftover"] = f"with {kept} select hist, word, round(cnt / total, 6) as k from h join t using (hist)"
    out["lm_weights_absolute"] = f"with {kept} select hist, word, round(k, 6) as k from (select hist, word, greatest(cnt - 0.5, 0) / total as k from h join t using (hist) union all select * from one)"
    out["lm_weights_witten_bell"] = f"with {kept} select hist, word, round(k, 6) as k from (select hist, word, cnt / (total + kinds) as k from h join t using (hist) join f using (hist) union all select * from one)"
    return out | methods.oracle_sql()


__all__ = ["flagship", "oracle_sql", "queries", "states"]
