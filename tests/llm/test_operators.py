"""The ten operators against brute force on small tables with nulls, empty and long texts, ties, repeats and extra columns."""

import hashlib
import re
import zlib
from collections import Counter

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

pytest.importorskip("disttrain.llm")
from disttrain.llm import exact_dedup, fingerprints, kdtree_sharding, pii_surrogates, queries, source_mixing, toxicity  # noqa: E402
from disttrain.llm.components import connected_components  # noqa: E402
from disttrain.llm.language_id import LanguageId  # noqa: E402
from disttrain.llm.length_histogram import length_histogram, quantile, truncated_totals, with_suffix_sums  # noqa: E402
from disttrain.llm.near_dedup import NearDedup  # noqa: E402
from disttrain.llm.packing import Packer, assign  # noqa: E402
from disttrain.llm.source_mixing import SourceMix, capped_shares, split_quotas  # noqa: E402
from disttrain.llm.tokenizing import WordTokenizer  # noqa: E402

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size string, shard string, kept string"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def words(i, n=60):
    return " ".join(f"w{(i * 7919 + k * 104729) % 9973}" for k in range(n))


def texts():
    base = words(1, 200).split(" ")
    out = [None, "", " \t\n", "one", "one two", words(2), words(2), words(2).replace(" ", "  ", 3), "x" * 50_000, words(3, 9000)]
    for k in range(90):
        w = list(base)
        w[(k * 3) % 200] = f"edit{k}"
        out.append(" ".join(w))
    out += [words(i, 5 + i % 80) for i in range(20, 60)]
    out += ["Größe der Straße, äußerst schön", "ﬁ 漢字 и кириллица", "12345 !!!"]
    return out


@pytest.fixture(scope="module")
def frame():
    t = texts()
    return pd.DataFrame({"doc_id": range(10, 10 + len(t)), "text": t, "lang": [None, "en", "de"] * (len(t) // 3) + ["en"] * (len(t) % 3), "source": ["hot" if i % 3 else (f"s{i % 4}" if i % 5 else None) for i in range(len(t))]})


@pytest.fixture(scope="module")
def docs(spark, frame):
    rows = [(int(r.doc_id), r.text, r.lang, r.source, None, "clash", "clash", "clash") for r in frame.itertuples()]
    return spark.createDataFrame(rows, SCHEMA).repartition(5).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def tokenizer():
    return WordTokenizer(queries.tokenizer_path())


def reference_ids(tokenizer, frame):
    from tokenizers import Tokenizer

    engine = Tokenizer.from_file(tokenizer.path)
    return {i: [*engine.encode(t or "", add_special_tokens=False).ids, 2] for i, t in zip(frame.doc_id, frame.text)}


# -- exact dedup


def test_golomb_round_trip():
    rng = np.random.default_rng(0)
    for n in (0, 1, 5, 1000):
        low, high = exact_dedup.owner_range(3, 7)
        v = np.unique(rng.integers(low, high - 1, n, dtype=np.uint64))
        coded = exact_dedup.golomb_encode(v, low, high)
        assert (exact_dedup.golomb_decode(coded, len(v), low) == v).all()
        assert n < 1000 or len(coded) < 8 * len(v)


def test_exact_dedup(docs, frame, spark, empty):
    got = exact_dedup.deduplicate(docs).toPandas().set_index("doc_id")
    norm = frame.text.map(lambda t: re.sub(r"[\x20\x09-\x0D]+", " ", t or ""))
    keep = frame.doc_id.groupby(norm).transform("min")
    assert len(got) == len(frame)
    for i, k, t, n in zip(frame.doc_id, keep, norm, norm.groupby(norm).transform("size")):
        assert tuple(got.loc[i]) == (k, n, k == i, hashlib.sha256(t.encode()).hexdigest())
    assert exact_dedup.drop_copies(docs).count() == keep.nunique()
    assert exact_dedup.drop_copies(docs).columns == docs.columns
    assert exact_dedup.deduplicate(empty).count() == 0
    odd = spark.createDataFrame([(None, "a"), (None, "a"), (3, "a"), (3, "a")], "doc_id long, text string")
    assert [tuple(r)[1:4] for r in exact_dedup.deduplicate(odd).where("doc_id is null").collect()] == [(3, 4, False)] * 2


# -- near dedup


def brute_components(frame, k, percent):
    low = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    sets = []
    for t in frame.text:
        w = WORD.findall((t or "").translate(low))
        sets.append({tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))} if w else set())
    root = list(range(len(sets)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(sets)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= percent * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {d: frame.doc_id[find(i)] for i, d in enumerate(frame.doc_id)}, [len(s) for s in sets]


@pytest.mark.parametrize("op", [NearDedup(3, 85, 26, 5), NearDedup(), NearDedup(3, 97, 26, 5, group=20), NearDedup(3, 97, 20, 5, group=4)])
def test_near_dedup_against_all_pairs(docs, frame, op):
    """At 97 percent the edited copies hang together in candidates but not in links; groups of 4 make the clump exceed the bands."""
    want, sizes = brute_components(frame, op.words, op.percent)
    got = op.link(docs).toPandas().set_index("doc_id")
    assert {i: r.component_id for i, r in got.iterrows()} == want
    assert list(got.n_shingles[frame.doc_id]) == sizes
    assert (got.kept == (got.component_id == got.index)).all()


def test_near_dedup_drop(docs, empty, frame):
    out = NearDedup().drop(docs)
    assert out.columns == docs.columns and out.count() == len(set(brute_components(frame, 5, 80)[0].values()))
    assert NearDedup().link(empty).count() == 0


def test_signature_estimates_likeness():
    rng = np.random.default_rng(1)
    a = rng.integers(0, 2**63, 400, dtype=np.uint64)
    op = NearDedup(bands=128, rows=4)
    same = (op.signature(a[:300]) == op.signature(a[100:])).mean()
    assert abs(same - 0.5) < 0.1


def test_components(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(1, 60)] + [(100, k) for k in range(101, 400)] + [(7, 7)], "a long, b long")
    got = dict(map(tuple, connected_components(edges).collect()))
    assert all(got[i] == 1 for i in range(1, 61)) and all(got[i] == 100 for i in range(100, 400))


# -- packing and token counts


def test_assign_fills_and_balances():
    rng = np.random.default_rng(0)
    lengths = [int(x) for x in rng.integers(1, 900, 400)] + [5000, 100, 100]
    pieces = assign(lengths, 1000)
    used = Counter()
    for _, _, n, s, o in sorted(pieces, key=lambda p: (p[3], p[4])):
        assert used[s] == o
        used[s] += n
    assert max(used.values()) <= 1000 and len(used) * 1000 - sum(lengths) < 1000
    done = Counter()
    for i, start, n, _, _ in sorted(pieces):
        assert done[i] == start
        done[i] += n
    assert [done[i] for i in range(len(lengths))] == lengths
    cost = Counter()
    for _, _, n, s, _ in pieces:
        cost[s] += n * n
    partial = sorted(c for s, c in cost.items() if c != 1000 * 1000)
    assert partial[-1] < 2.5 * max(partial[len(partial) // 2], 1)


def test_packing(docs, frame, tokenizer, empty):
    ids = reference_ids(tokenizer, frame)
    out = Packer(tokenizer, room=512, window=20_000, with_ids=True).run(docs).toPandas()
    for i, g in out.sort_values("start").groupby("doc_id"):
        assert np.concatenate([np.frombuffer(b, "<u4") for b in g.ids]).tolist() == ids[i]
        assert list(g.start) == [0, *np.cumsum(g.length)[:-1]] and (g.doc_tokens == len(ids[i])).all()
        assert [zlib.crc32(b) for b in g.ids] == list(g.ids_crc32)
    for _, g in out.sort_values("offset").groupby("sequence_id"):
        assert list(g.offset) == [0, *np.cumsum(g.length)[:-1]] and g.length.sum() <= 512
    assert set(out.doc_id) == set(frame.doc_id)
    assert Packer(tokenizer).run(empty).count() == 0


def test_tokenizer_is_exact(tokenizer):
    from tokenizers import Tokenizer

    engine = Tokenizer.from_file(tokenizer.path)
    odd = ["It's we'RE don't 'LL x²³ ½a ªº µ ÀÉÎ ÿ \xa0 b\x85c \x1c _a_b--c!!?? 12345 <|endoftext|>", "漢字 İstanbul ΣΑΣ ﬁ é", "a" * 3000, "'s's rock'n'roll l'été", "×÷ß ẞ", "\r\n\t", "😀 x"]
    for t in odd:
        assert np.frombuffer(tokenizer.ids(t), "<u4").tolist() == engine.encode(t, add_special_tokens=False).ids, t


def test_length_histogram(docs, frame, tokenizer, empty):
    lengths = np.array([len(x) - 1 for x in reference_ids(tokenizer, frame).values()])
    hist = length_histogram(docs, tokenizer).cache()
    summed = with_suffix_sums(hist, block=16).cache()
    for r in summed.collect():
        assert r.documents_at_least == (lengths >= r.length).sum() and r.tokens_at_least == lengths[lengths >= r.length].sum()
        assert r.truncated_tokens == np.minimum(lengths, r.length).sum() and r.total_tokens == lengths.sum()
    for r in truncated_totals(hist, [1, 50, 100_000]).collect():
        assert r.tokens_kept == np.minimum(lengths, r.context_limit).sum() and r.documents_cut == (lengths > r.context_limit).sum()
    assert quantile(summed, 0.5) == np.quantile(lengths, 0.5, method="inverted_cdf")
    assert with_suffix_sums(length_histogram(empty, tokenizer)).count() == 0


# -- mixing and sharding


def test_shares_stop_at_caps():
    t = capped_shares([100, 10, 50, 0], [5, 2, 1, 5], 240, 2)
    assert sum(t) == pytest.approx(240) and t[1] == 20 and t[3] == 0 and all(x <= 2 * s for x, s in zip(t, [100, 10, 50, 0]))


def test_quotas_are_exact():
    q = np.array([100, 0, 7, 33])
    d = split_quotas(q, 7, 3)
    assert (d.sum(axis=1) == q).all() and d.sum(axis=0).max() - d.sum(axis=0).min() <= 2 and (d == split_quotas(q, 7, 3)).all()


def test_mixing(docs, frame, empty):
    got = SourceMix(block_documents=4).digest(docs).toPandas().set_index("doc_id")
    size = frame.text.map(lambda t: len(WORD.findall(t or "")))
    assert list(got["size"][frame.doc_id]) == list(size)
    by = pd.DataFrame({"s": frame.source.fillna("~"), "size": size, "taken": got.taken[frame.doc_id].to_numpy(), "target": got.target[frame.doc_id].to_numpy(), "ss": got.source_size[frame.doc_id].to_numpy()})
    assert (by.taken <= 2 * by["size"]).all()
    for _, g in by.groupby("s"):
        assert (g.ss == g["size"].sum()).all() and abs(g.taken.sum() - g.target.iloc[0]) <= g["size"].max()
    assert sum(g.target.iloc[0] for _, g in by.groupby("s")) == pytest.approx(1.5 * size.sum())
    mixed = SourceMix(block_documents=4).mix(docs)
    counts = Counter(r.doc_id for r in mixed.select("doc_id").collect())
    assert mixed.columns == docs.columns
    taken = {i: t // s for i, t, s in zip(got.index, got.taken, got["size"]) if s}
    assert all(counts[i] == n for i, n in taken.items())
    assert SourceMix().digest(empty).count() == 0 and SourceMix().mix(empty).count() == 0


def test_sharding(spark, empty):
    rows = [(i, words(i % 300, 20 + i % 37), "en", f"s{i % 3}", None, "c", "c", "c") for i in range(2000)] + [(5000, None, None, None, None, None, None, None), (5001, "", None, None, None, None, None, None)]
    docs = spark.createDataFrame(rows, SCHEMA).repartition(3)
    out = kdtree_sharding.shard_by_tree(docs, 7).toPandas().set_index("doc_id")
    text = {r[0]: r[1] for r in rows}
    assert len(out) == len(rows) and (out.law == "bytes").all()
    for i, r in out.iterrows():
        raw = (text[i] or "").encode()
        assert r["size"] == len(raw) + 8 and r.text_crc32 == zlib.crc32(raw)
    sums = out.groupby("shard")["size"].sum()
    assert len(sums) == 7 and sums.max() / sums.min() < 1.1
    for _, g in out.groupby("shard"):
        assert sorted(g.slot) == list(range(len(g)))
    assert (out.groupby(out.index.map(lambda i: text[i] if text[i] is not None else "\0")).shard.nunique() == 1).all()
    assert kdtree_sharding.shard_by_tree(empty, 24).count() == 0


# -- fingerprints and personal data


def test_fingerprints(docs, frame, spark, empty):
    got = fingerprints.fingerprint_documents(docs).toPandas().set_index("doc_id")
    t, ids = [x or "" for x in frame.text], list(frame.doc_id)

    def shingles(x):
        w = [y for y in re.split(r"[\x20\x09-\x0D]+", x.lower()) if y]
        return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()

    apart = []
    for k, i in enumerate(ids):
        n, following = len(t[k]), t[(k + 1) % len(t)]
        edited = t[k][: n - n // 4] + following[: n // 4]
        r = got.loc[i]
        assert r.n_chars == n and r.edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
        for near, other in ((r.near_edited, edited), (r.near_next, following)):
            a, b = shingles(t[k]), shingles(other)
            apart.append(near - (len(a & b) / len(a | b) if a | b else 1.0))
    assert np.sqrt(np.mean(np.square(apart))) < 0.05 and np.abs(apart).max() < 0.2
    same = got.fingerprint[frame.doc_id].groupby(list(frame.text.fillna(""))).nunique()
    assert (same == 1).all()
    assert fingerprints.fingerprint_documents(empty).count() == 0
    alone = spark.createDataFrame([(None, "a b"), (4, "c d e f")], "doc_id long, text string")
    assert fingerprints.fingerprint_documents(alone).count() == 2


PRIVATE = [
    "mail jane.doe7@mail3.example.com or JANE@x.org, card 4716 8374 0561 9182? 4111111111111111 5374040645122205",
    "call +1 (656) 555-6669 or +49 30 1234567, from 221.26.125.211 to 10.0.0.1.",
    'token = "ffc3105535f423f352535e4ac53b5fefe076ac6d" ssn 123-45-6789 IBAN DE89370400440532013000',
    "Mrs Anna Schmidt met Mr Peter Smith. Господин Иванов saw Dr Who and Mrs Anna Schmidt.",
]


def replaced(spark, rows, key="k"):
    out = pii_surrogates.replace_personal_data(spark.createDataFrame(rows, "doc_id long, text string"), key)
    return out.collect()


def test_surrogates(spark, empty):
    rows = [(i, t) for i, t in enumerate(PRIVATE)] + [(10, "call +1 (656) 555-6669 again"), (11, "no data here 12 34"), (12, None), (13, ""), (14, PRIVATE[0])]
    out = {r.doc_id: r for r in replaced(spark, rows)}
    for secret in ("jane.doe7@mail3.example.com", "JANE@x.org", "4111111111111111", "5374040645122205", "555-6669", "221.26.125.211", "10.0.0.1", "ffc3105535f423f352535e4ac53b5fefe076ac6d", "123-45-6789", "DE89370400440532013000", "Schmidt", "Peter", "Иванов"):
        assert all(secret not in (r.text or "") for r in out.values()), secret
    assert out[11].text == "no data here 12 34" and out[12].text is None and out[13].text == "" and out[11].n_entities == 0
    assert out[0].text == out[14].text
    phone = re.search(r"\+1 \(\d{3}\) \d{3}-\d{4}", out[1].text).group()
    assert phone in out[10].text
    assert re.search(r"[0-9a-f]{40}", out[2].text) and re.search(r"\d{3}-\d{2}-\d{4}", out[2].text)
    assert all(0 <= int(x) <= 255 for x in re.search(r"(\d+)\.(\d+)\.(\d+)\.(\d+)", out[1].text).groups())
    card = re.search(r"\b\d{16}\b", out[0].text).group()
    assert sum(d if i % 2 == 0 else d // 5 + 2 * d % 10 for i, d in enumerate(map(int, reversed(card)))) % 10 == 0
    account = re.search(r"DE\d{20}", out[2].text).group()
    assert int("".join(str(int(c, 36)) for c in account[4:] + account[:4])) % 97 == 1
    names = re.findall(r"(Mrs|Mr|Dr|Господин) (\w+)", out[3].text)
    assert names[0] == names[-1] and re.fullmatch("[А-Яа-я]+", dict(names)["Господин"]) and names[0][1].endswith("na") and names[1][1].endswith("r")
    assert pii_surrogates.replace_personal_data(empty.select("doc_id", "text"), "k").count() == 0


ALONE = {
    "email": "a@b.org",
    "secret": "a1b2c3d4e5f6a1b2c3d4e5f6a1b2c3d4",
    "iban": "DE89 3704 0044 0532 0130 00",
    "ip6": "fe80::1",
    "ip": "8.8.8.8",
    "phone": "+1 23 45",
    "ssn": "123-45-6789",
    "card": "4111 1111 1111 1111",
    "name": "Dr Who",
}


def test_each_pattern_alone_is_found(spark):
    """One entity a document and nothing else that could pass the prefilter; keys and names without digits too."""
    assert set(ALONE) == set(pii_surrogates.PATTERNS)
    more = [("secret", "AKIA" + "ABCD" * 4), ("secret", "ghp_" + "abcd" * 9), ("secret", "sk-" + "abcd" * 5), ("ip", "1.2.3.4"), ("name", "Prof. Who")]
    more += [("phone", "+16565556669"), ("phone", "030 1234567"), ("phone", "0049 30 1234567"), ("ip6", "2001:db8:0:0:0:ff00:42:8329"), ("ip6", "::1")]
    more += [("name", f"{t} Иванов") for ts in pii_surrogates.TITLES.values() for t in ts]
    cases = [*ALONE.items(), *more]
    rows = [(i, f"it is {e} now") for i, (_, e) in enumerate(cases)] + [(100 + i, f"it is {e} now or 12") for i, (_, e) in enumerate(cases)]
    got = {r.doc_id: r for r in replaced(spark, rows)}
    for i, (kind, entity) in enumerate(cases):
        assert got[i].n_entities == 1 and got[i].entity_types == [kind] and entity not in got[i].text, entity
        assert got[i].text + " or 12" == got[100 + i].text, entity
    # Formats: a calling code stays, and so do groups, signs and lengths.
    text = {e: got[i].text.removeprefix("it is ").removesuffix(" now") for i, (_, e) in enumerate(cases)}
    assert re.fullmatch(r"\+1\d{10}", text["+16565556669"]) and re.fullmatch(r"0\d\d \d{7}", text["030 1234567"]) and re.fullmatch(r"0049 \d\d \d{7}", text["0049 30 1234567"])
    assert re.fullmatch(r"DE\d\d(?: \d{4}){4} \d\d", text["DE89 3704 0044 0532 0130 00"])


def test_spellings_of_one_entity(spark):
    rows = [
        (1, "Jane@X.org wrote to jane@x.org and JANE@X.ORG"),
        (2, "+49 30 1234567 is 0049-30-1234567 and +49301234567"),
        (3, "4111 1111 1111 1111 or 4111-1111-1111-1111 or 4111111111111111"),
        (4, "Mrs Anna Schmidt and Mrs Schmidt: Schmidt, Anna Schmidt's and Anna. Schmidtke stays."),
        (5, "Mr Hans-Peter Meyer, Dr. Ludwig van der Meyer and Prof. Dr. Clara Meyer"),
        (6, "Dr Anna Braun, the same Mrs Anna Braun"),
    ]
    out = {r.doc_id: r.text for r in replaced(spark, rows)}
    a, b, c = re.findall(r"\S+@\S+", out[1])
    assert a.lower() == b == c.lower() and c == c.upper() and a[0].isupper() and "jane" not in b
    digits = [re.sub(r"\D", "", x).removeprefix("00") for x in re.split(" is | and ", out[2])]
    assert len(set(digits)) == 1 and digits[0].startswith("49") and digits[0] != "49301234567"
    assert len({re.sub(r"\D", "", x) for x in out[3].split(" or ")}) == 1
    m = re.fullmatch(r"Mrs (\w+) (\w+) and Mrs (\w+): (\w+), (\w+) (\w+)'s and (\w+)\. Schmidtke stays\.", out[4])
    given, family, *rest = m.groups()
    assert rest == [family, family, given, family, given] and given != "Anna" and family != "Schmidt"
    m = re.fullmatch(r"Mr (\w+-\w+) (\w+), Dr\. (\w+) van der (\w+) and Prof\. Dr\. (\w+) (\w+)", out[5])
    assert m.group(2) == m.group(4) == m.group(6) and not {"Hans", "Peter", "Meyer", "Clara"} & set(re.findall(r"\w+", out[5]))
    m = re.fullmatch(r"Dr (\w+) (\w+), the same Mrs (\w+) (\w+)", out[6])
    assert m.groups()[:2] == m.groups()[2:] and m.group(1).endswith("na")


def test_surrogates_stay_distinct(spark):
    """Entities drawn from few values clash at first; overrides keep them apart, none is one that occurs, and a full space widens."""
    rows = [(i, f"10.0.{i // 250}.{i % 250}") for i in range(1000)]
    letters = "abcdefghijklmnopqrstuvwxyz"
    rows += [(2000 + i, f"{a}@{b}.org") for i, (a, b) in enumerate((a, b) for a in letters for b in letters)]
    new = {r.text for r in replaced(spark, rows)}
    assert len(new) == len(rows) and not new & {t for _, t in rows} and sum(x.endswith(".org") for x in new) == 676


def test_rows_that_repeat_are_replaced_each(spark):
    rows = [(1, PRIVATE[0]), (1, PRIVATE[0]), (1, PRIVATE[1]), (None, PRIVATE[1]), (None, None)]
    got = replaced(spark, rows)
    assert len(got) == 5 and len({r.text for r in got}) == 3 and all(r.n_entities > 0 for r in got if r.text)


# -- rows that repeat a doc_id, with equal and with other texts


@pytest.fixture(scope="module")
def repeats(spark):
    near = words(8, 60).split(" ")
    other = " ".join([*near[:59], "changed"])
    rows = [(3, words(7)), (3, words(7)), (3, words(9)), (4, " ".join(near)), (4, other), (1, words(9)), (5, "alone"), (5, None), (None, words(7)), (None, words(7)), (6, "a  b"), (6, "a b"), (7, "")]
    return spark.createDataFrame([(i, t, "en", "s", None, "c", "c", "c") for i, t in rows], SCHEMA).repartition(3).cache()


def test_repeats_in_exact_dedup(repeats):
    got = sorted((tuple(r)[:4] for r in exact_dedup.deduplicate(repeats).collect()), key=str)
    assert len(got) == 13
    rows = [(r.doc_id, re.sub(r"[\x20\x09-\x0D]+", " ", r.text or "")) for r in repeats.collect()]
    assert sum(kept for _, _, _, kept in got) == len({t for _, t in rows})
    out = [(r.doc_id, r.text) for r in exact_dedup.drop_copies(repeats).collect()]
    assert len(out) == len({t for _, t in rows}) and (3, words(7)) in out and (1, words(9)) in out and (3, words(9)) not in out


def test_repeats_in_near_dedup(repeats):
    rows = NearDedup().link(repeats).collect()
    assert len(rows) == 13
    assert sorted(r.component_id for r in rows if r.doc_id == 3) == [1, 3, 3] and {r.component_id for r in rows if r.doc_id == 4} == {4}
    out = [(r.doc_id, r.text) for r in NearDedup().drop(repeats).collect()]
    assert out.count((3, words(7))) == 1 and (1, words(9)) in out and (3, words(9)) not in out and sum(i == 4 for i, _ in out) == 1
    assert sum(i is None for i, _ in out) == 2 and (5, None) in out


def test_repeats_in_mixing(repeats):
    got = SourceMix(block_documents=2).digest(repeats).collect()
    assert len(got) == 13 and all(r.taken <= 2 * r.size for r in got)
    assert abs(sum(r.taken for r in got) - got[0].target) <= 3 * 60
    assert sorted(got, key=str) == sorted(SourceMix(block_documents=2).digest(repeats.repartition(7)).collect(), key=str)
    assert SourceMix(block_documents=2).mix(repeats).count() == sum(len(r.shards) for r in got)


def test_repeats_in_fingerprints(repeats):
    got = fingerprints.fingerprint_documents(repeats).collect()
    assert len(got) == 13
    by = Counter((r.doc_id, r.fingerprint, r.edited_sha256) for r in got if r.doc_id == 3)
    assert sorted(by.values()) == [1, 2]
    same = [r.edited_sha256 for r in got if r.doc_id is None]
    assert len(same) == 2 and len(set(same)) == 1


def test_repeats_elsewhere(repeats, tokenizer):
    out = kdtree_sharding.shard_by_tree(repeats, 3).collect()
    assert len(out) == 13 and all(sorted(r.slot for r in out if r.shard == s) == list(range(sum(r.shard == s for r in out))) for s in {r.shard for r in out})
    packed = Packer(tokenizer).run(repeats).collect()
    assert len(packed) == 13 and sum(r.length for r in packed) == sum(r.doc_tokens for r in packed)
    hist = length_histogram(repeats, tokenizer)
    assert hist.agg({"documents": "sum"}).first()[0] == 13
    labels = repeats.select("doc_id").distinct().withColumn("toxic", (F.col("doc_id") % 2).cast("int"))
    assert toxicity.Toxicity().score(repeats, labels).count() == 13 and toxicity.Toxicity().keep_clean(repeats, labels).columns == repeats.columns
    op = LanguageId()
    assert op.predict(repeats, op.train(repeats)).count() == 13


def test_stages_take_empty_tables(empty, spark):
    labels = spark.createDataFrame([], "doc_id long, toxic int")
    for out in (toxicity.Toxicity().keep_clean(empty, labels), exact_dedup.drop_copies(empty), NearDedup().drop(empty)):
        assert out.count() == 0 and out.columns == empty.columns


# -- models


def test_ordinal_model_recovers_order():
    rng = np.random.default_rng(0)
    features = np.arange(4)
    rows, y = [], []
    for _ in range(600):
        on = np.flatnonzero(rng.random(4) < 0.3)
        score = 2.5 * np.log(2) * (on < 2).sum() + rng.logistic() * 0.5
        rows.append((on, np.ones(len(on))))
        y.append(int(score > 1) + int(score > 2.6))
    m = toxicity.fit_ordinal(rows, np.array(y), features)
    assert (np.diff(m.thresholds) > 0).all() and m.weights[:2].min() > m.weights[2:].max() + 1
    p = m.grades(np.array([0.0, 3.0, 6.0]))
    assert np.allclose(p.sum(axis=1), 1) and (np.diff(p @ np.arange(3)) > 0).all()


def test_toxicity(spark, empty):
    bad = ["vile", "rotten", "nasty"]
    rows, labels, rng = [], [], np.random.default_rng(0)
    for i in range(400):
        toxic = i % 5 == 0
        rows.append((i, " ".join(f"w{x}" for x in rng.integers(0, 500, 30)) + (" " + " ".join(bad[: 1 + i % 3] * (1 + i % 4)) if toxic else "")))
        if i % 2 == 0:
            labels.append((i, int(toxic) if i % 46 else None))
    rows += [(900, None), (901, ""), (902, "VILE, nasty!")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    lab = spark.createDataFrame([*labels, (None, 1), (99999, 1)], "doc_id long, toxic int")
    got = {r.doc_id: r for r in toxicity.Toxicity().score(docs, lab).collect()}
    assert len(got) == len(rows)
    assert all(got[i].toxic == (i % 5 == 0) for i in range(400)) and got[902].toxic and not got[900].toxic and not got[901].toxic
    assert all(0 <= r.expected_severity <= 3 and r.kept != r.toxic for r in got.values())
    assert toxicity.Toxicity().keep_clean(docs, lab).count() == sum(r.kept for r in got.values())
    none = toxicity.Toxicity().score(docs, lab.where("toxic = 0"))
    assert none.where("toxic").isEmpty() and toxicity.Toxicity().score(empty, lab).count() == 0


def test_language_id(spark, empty):
    stems = {"aa": ["taka", "mora", "silu"], "bb": ["schrö", "pfelt", "zwüng"], "cc": ["вода", "снег", "река"]}
    rows = [(i, " ".join(stems[k][(i * 7 + j) % 3] for j in range(20)), k) for i in range(150) for k in [list(stems)[i % 3]]]
    rows += [(900, None, "aa"), (901, "", None), (902, "123 !!", "bb"), (903, "река снег", None), (904, "漢" * 30, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    op = LanguageId()
    model = op.train(docs.where("doc_id % 4 <> 2 and doc_id < 900"))
    got = {r.doc_id: r for r in op.predict(docs, model).collect()}
    assert all(got[i].lang_pred == k for i, _, k in rows[:150])
    assert [got[i].lang_pred for i in (900, 901, 902)] == ["und"] * 3 and got[903].lang_pred == "cc" and got[904].rejected and got[904].lang_pred in stems
    assert all(0 <= r.score <= 1 for r in got.values())
    assert op.train(empty) is None and {r.lang_pred for r in op.predict(docs, None).collect()} == {"und"}


def test_words_counts(spark):
    df = spark.createDataFrame([(None,), ("",), (" a\x0bb\xa0c d\n",)], "text string")
    assert [r[0] for r in df.select(source_mixing.words(F.col("text"))).collect()] == [0, 0, 3]
