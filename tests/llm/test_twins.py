"""Operators that SQL cannot express, against plain Python twins over the smallest documents."""

import numpy as np
import pytest
import regex

pytest.importorskip("disttrain.llm")
from disttrain.llm import pii_surrogates, queries  # noqa: E402
from disttrain.llm.arrow_text import word_hashes  # noqa: E402
from disttrain.llm.language_id import _DIM, LanguageId  # noqa: E402
from disttrain.llm.toxicity import _BITS, NON_ALNUM, Toxicity  # noqa: E402


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


def mentions(text):
    """What is replaced in a text: the patterns' matches and the words of titled names."""
    late = pii_surrogates._LATE
    every = "|".join(f"(?:{p})" for k, p in sorted(pii_surrogates.PATTERNS.items(), key=lambda x: x[0] in late))
    found = [m.group() for m in regex.finditer(every, text)]
    names = set()
    for m in found:
        if regex.match(pii_surrogates._TITLES, m):
            names |= set(regex.findall(pii_surrogates._WORD, regex.sub("^" + pii_surrogates._TITLES, "", m)))
    if names:
        every += r"|\b(?:" + "|".join(sorted(names, key=lambda w: (-len(w), w))) + r")\b"
    return [m.span() for m in regex.finditer(every, text)]


def test_surrogates_leave_the_rest_alone(spark, docs, sf):
    text = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
    got = {r.doc_id: r for r in queries.op3_pii(spark, sf).collect()}
    assert got.keys() == text.keys()
    seen, changed = 0, {}
    for i, t in text.items():
        if t is None:
            assert got[i].text is None
            continue
        spans = mentions(t)
        assert got[i].n_entities == len(spans)
        new, at, end = got[i].text, 0, 0
        gaps = [t[a:b] for a, b in zip([0, *(b for _, b in spans)], [*(a for a, _ in spans), len(t)], strict=True)]
        # The text between mentions is there, in order; what stands for a mention is not the mention.
        for gap, (a, b) in zip(gaps, spans, strict=False):
            assert new.startswith(gap, at)
            at += len(gap)
            following = t[b : b + 12]
            end = new.index(following, at) if following else len(new)
            put = new[at:end]
            assert put != t[a:b]
            if not regex.search(pii_surrogates._TITLE, t[a:b]):
                assert changed.setdefault(t[a:b], put) == put
            at, seen = end, seen + 1
        assert new.endswith(gaps[-1])
    assert seen > 20 and len(set(changed.values())) == len(changed)


def test_toxicity_scores(spark, docs, sf):
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    op = Toxicity()
    model = op.train(docs, labels)
    weight = dict(zip(model.features.tolist(), model.weights, strict=True))

    def key(word):
        raw = np.frombuffer(word.encode(), np.uint8)
        return int(word_hashes(raw, np.array([0, len(raw)]), NON_ALNUM)[0][0] >> np.uint64(64 - _BITS))

    text = {r.doc_id: r.text or "" for r in docs.select("doc_id", "text").collect()}
    for r in op.score(docs, labels).collect():
        lower = "".join(c.lower() if "A" <= c <= "Z" else c for c in text[r.doc_id])
        words = regex.findall(r"(?:[0-9a-z]|[^\x00-\x7f])+", lower)
        score = sum(np.log1p(words.count(w)) * weight.get(key(w), 0.0) for w in set(words))
        below = [1 / (1 + np.exp(score - c)) for c in model.thresholds]
        p = np.diff([0.0, *below, 1.0])
        assert r.p_toxic == pytest.approx(1 - p[0], abs=1e-9) and r.expected_severity == pytest.approx(p @ np.arange(len(p)), abs=1e-9)
        assert r.grade == int(p.argmax()) and r.toxic == (r.p_toxic >= 0.5) and r.kept != r.toxic


def grams(text):
    """Hashed pairs and triples of a text's bytes, as the operator defines them, one by one."""
    out = np.zeros(_DIM)
    raw = [b if b >= 128 or chr(b).isalpha() else 32 for b in text.lower().encode()]
    for k in (2, 3):
        for i in range(len(raw) - k + 1):
            part = raw[i : i + k]
            if all(b == 32 for b in part):
                continue
            h = part[0] * 2654435761 % 2**32
            for b in part[1:]:
                h = (h * 0x01000193 % 2**32) ^ (b * 2654435761 % 2**32)
            h ^= h >> 15
            h = h * 0x2C1B3C6D % 2**32
            out[h >> 20] += 1
    return out


def test_languages(spark, docs):
    op = LanguageId()
    model = op.train(docs.where("doc_id % 4 <> 2"))
    got = {r.doc_id: r for r in op.predict(docs, model).collect()}
    checked = 0
    for r in docs.select("doc_id", "text").collect():
        if r.text is None or not any(c.isalpha() for c in r.text):
            assert got[r.doc_id].lang_pred == "und" and got[r.doc_id].score == 0
        elif len(r.text) < 1500:
            x = np.log1p(grams(r.text)) * model.idf
            near = (x / max(np.linalg.norm(x), 1e-12)) @ model.matrix.T
            assert got[r.doc_id].lang_pred == model.langs[model.owner[near.argmax()]] and got[r.doc_id].score == pytest.approx(near.max(), abs=1e-4)
            checked += 1
    assert checked > 30
