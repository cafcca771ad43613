"""The pipeline's stages, each on its own input, against brute force."""

import re
from collections import Counter

import numpy as np
import pytest

from disttrain.llm import storage

corpus_pipeline = pytest.importorskip("corpus_pipeline")

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def shingles(text):
    w = WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def test_stages(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, rows = docs.columns, {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, sf)
        out.write.parquet(str(tmp_path / name))
        rows[name] = before, after = docs.collect(), spark.read.parquet(str(tmp_path / name)).collect()
        docs = spark.read.parquet(str(tmp_path / name))
        if name != "packing":
            assert docs.columns == columns
            assert not {tuple(r) for r in after} - {tuple(r) for r in before}
    # Toxicity: labelled toxic documents go and labelled clean ones stay, but for few.
    label = {r.doc_id: r.toxic for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    kept = {r.doc_id for r in rows["toxicity"][1]}
    wrong = sum((i in kept) == bool(t) for i, t in label.items() if i in {r.doc_id for r in rows["toxicity"][0]} and t is not None)
    assert wrong <= 0.05 * len(label)
    # Exact copies: the smallest doc_id of each text.
    best = {}
    for r in rows["exact_dedup"][0]:
        key = re.sub(r"[\x20\x09-\x0D]+", " ", r.text or "")
        best[key] = min(best.get(key, r.doc_id), r.doc_id)
    assert sorted(r.doc_id for r in rows["exact_dedup"][1]) == sorted(best.values())
    # Near copies: the smallest doc_id of each component of all pairs.
    given = sorted(rows["near_dedup"][0], key=lambda r: r.doc_id)
    sets, root = [shingles(r.text) for r in given], list(range(len(given)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(sets)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    assert sorted(r.doc_id for r in rows["near_dedup"][1]) == [given[i].doc_id for i in range(len(given)) if find(i) == i]
    # Mixing: targets by weight with caps, sources near them, no document above twice.
    size = {r.doc_id: len(WORD.findall(r.text or "")) for r in rows["mixing"][0]}
    source = {r.doc_id: r.source for r in rows["mixing"][0]}
    total, taken = Counter(), Counter()
    for i, n in size.items():
        total[source[i]] += n
    for r in rows["mixing"][1]:
        taken[r.source] += size[r.doc_id]
    order = sorted(total, key=lambda s: (s is None, s or ""))
    weight = {s: (5, 2, 1)[k % 3] for k, s in enumerate(order)}
    target, open_, left = {}, set(order), 1.5 * sum(total.values())
    while open_:
        share = {s: left * weight[s] / sum(weight[x] for x in open_) for s in open_}
        over = [s for s in open_ if share[s] >= 2 * total[s]]
        for s in over or open_:
            target[s] = 2 * total[s] if over else share[s]
        left -= sum(2 * total[s] for s in over)
        open_ = open_ - set(over) if over else set()
    assert all(abs(taken[s] - target[s]) <= max(size[i] for i in size if source[i] == s) for s in order)
    assert max(Counter(r.doc_id for r in rows["mixing"][1]).values()) <= 2
    # Packing: every row's ids once, in order, in sequences without gaps.
    from tokenizers import Tokenizer

    engine = Tokenizer.from_file(corpus_pipeline.tokenizer_path())
    want = Counter((r.doc_id, tuple([*engine.encode(r.text or "", add_special_tokens=False).ids, 2])) for r in rows["packing"][0])
    used, held = Counter(), {}
    for r in sorted(rows["packing"][1], key=lambda r: (r.sequence_id, r.offset)):
        assert used[r.sequence_id] == r.offset
        used[r.sequence_id] += r.length
        held.setdefault(r.doc_id, []).append((r.start, r.doc_tokens, np.frombuffer(r.ids, "<u4").tolist()))
    assert max(used.values()) <= 4096 and sum(used.values()) > 0.9 * 4096 * len(used) - 4096
    for i, pieces in held.items():
        copies = [ids for (d, ids), n in want.items() if d == i for _ in range(n)]
        assert Counter(len(x) for _, _, x in pieces) and sum(len(x) for _, _, x in pieces) == sum(map(len, copies))
        for start, n, x in pieces:
            assert any(len(c) == n and list(c[start : start + len(x)]) == x for c in copies)


def test_run(spark, sf):
    assert corpus_pipeline.run(spark, sf).count() > 100


def test_python_stages_get_bounded_batches(spark, sf, monkeypatch):
    """The stages that end in Python bound their batches, however large the session's are."""
    docs, sizes = spark.read.parquet(f"{sf}/documents.parquet"), []
    own = storage.settle

    def noted(df):
        sizes.append("PythonMapInArrow" in df._jdf.queryExecution().optimizedPlan().toString() or "MapInArrow" in df._jdf.queryExecution().optimizedPlan().toString())
        return own(df)

    monkeypatch.setattr(corpus_pipeline, "settle", noted)
    for stage in (corpus_pipeline.toxicity, corpus_pipeline.packing):
        plan = stage(spark, docs, sf)._jdf.queryExecution().optimizedPlan().toString()
        assert "MapInArrow" not in plan
    assert sizes == [True, True]
