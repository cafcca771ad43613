"""SQL of the registered queries, for an independent engine over the same tables."""

from __future__ import annotations

_TIES = "l_linenumber, l_shipdate, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag || l_linestatus"

#: Sequences ``w`` (a list of words) of each corpus.
WORDS = {
    "documents": r"select doc_id, lang, source, regexp_extract_all(s, '[\p{L}\p{N}]+') as w from (select doc_id, lang, source, unnest(regexp_split_to_array(lower(text), '[.!?\n]+')) as s from documents) where len(regexp_extract_all(s, '[\p{L}\p{N}]+')) > 0",
    "events": "select user_id, list(event_type order by ts, event_id) as w from events where event_type is not null group by user_id",
    "lineitem": f"select l_orderkey, list(l_returnflag || l_linestatus order by {_TIES}) as w from lineitem group by l_orderkey",
    "orders": "select o_custkey, list(replace(o_orderpriority || o_orderstatus, ' ', '_') order by o_orderdate, o_orderkey) as w from orders group by o_custkey",
    "pages": r"select page_id, regexp_extract_all(s, '[\p{L}\p{N}]+') as w from (select page_id, unnest(regexp_split_to_array(lower(regexp_replace(html, '<[^>]*>', chr(10), 'g')), '[.!?\n]+')) as s from pages) where len(regexp_extract_all(s, '[\p{L}\p{N}]+')) > 0",
}

_NAME = "replace(p_name, ' ', '_')"
WORDS["parts"] = f"select l_orderkey, list({_NAME} order by {_TIES.replace('l_returnflag || l_linestatus', _NAME)}) as w from lineitem join part on p_partkey = l_partkey group by l_orderkey"
WORDS["documents_en"] = WORDS["documents"].replace("from documents)", "from documents where lang = 'en')")
#: The side of a sequence: the portable hash of its words, below a million.
SIDE = "cast('0x' || substr(md5(array_to_string(w, ' ') || ':0'), 1, 8) as bigint) % 1000000"
WORDS["events_train"] = f"select * from ({WORDS['events']}) where {SIDE} >= 500000"
WORDS["events_held"] = f"select * from ({WORDS['events']}) where {SIDE} < 500000"


def grams(name: str, order: int, into: str = "g") -> str:
    """Common tables ``p`` (padded sequences) and ``into(n, gram, cnt)``."""
    return f"""{into}_p as (select list_concat(list_concat(['<s>'], w), ['</s>']) as w from ({WORDS[name]})),
    {into} as (select cast(n as integer) as n, array_to_string(list_slice(w, i, i + n - 1), ' ') as gram, count(*) as cnt
      from (select w, unnest(range(1, len(w) + 1)) as i from {into}_p), (select unnest(range(1, {order + 1})) as n) where i + n - 1 <= len(w) group by 1, 2)"""


def kept(name: str, order: int, cutoff: int) -> str:
    return f"{grams(name, order, 'every')}, g as (select * from every where n <= 2 or cnt >= {cutoff})"


#: History, last word and suffix of a gram.
PARTS = "string_split(gram, ' ') as ws"


def usage(name: str, order: int, cutoff: int) -> str:
    return f"""{kept(name, order, cutoff)},
    x as (select n - 1 as n, array_to_string(string_split(gram, ' ')[2:], ' ') as gram, cast(sum(cnt) as bigint) as c from g where n >= 3 group by 1, 2),
    u as (select g.n, g.gram, g.cnt, g.cnt - coalesce(x.c, 0) as use, array_to_string(string_split(g.gram, ' ')[:-2], ' ') as hist, string_split(g.gram, ' ')[-1] as word from g left join x on g.n = x.n and g.gram = x.gram where g.n >= 2),
    st as (select distinct hist, cast(n - 1 as integer) as len from u)"""


def arcs(name: str, order: int, cutoff: int) -> str:
    return f"""{usage(name, order, cutoff)},
    used as (select hist, word, use, n, string_split(gram, ' ') as ws from u where use > 0),
    cand as (select hist, word, array_to_string(ws[len(ws) - k + 1:], ' ') as dest, k from used, (select unnest(range(1, {order})) as k) where k <= len(ws) and word <> '</s>'),
    dst as (select c.hist, c.word, arg_max(c.dest, c.k) as dest from cand c join st on st.hist = c.dest group by 1, 2),
    a as (select used.hist, used.word, dst.dest, used.use from used left join dst on used.hist = dst.hist and used.word = dst.word)"""


def visits(name: str, order: int, cutoff: int) -> str:
    """Visits by length, from the longest histories down."""
    sql = arcs(name, order, cutoff) + """,
    come as (select hist, sum(c) as come from (select dest as hist, use as c from a where dest is not null union all select '<s>', use from u where n = 2 and hist = '<s>') group by 1),
    gone as (select hist, sum(use) as gone from u group by 1),
    base as (select st.hist, st.len, coalesce(come, 0) as come, coalesce(gone, 0) as gone from st left join come using (hist) left join gone using (hist))"""
    above = None
    for n in range(order - 1, 0, -1):
        more = f"left join (select array_to_string(string_split(hist, ' ')[2:], ' ') as hist, sum(flow) as f from v{n + 1} group by 1) f using (hist)" if above else ""
        extra = "+ coalesce(f.f, 0)" if above else ""
        sql += f", v{n} as (select hist, len, cast(come {extra} as bigint) as visits, cast(come {extra} - gone as bigint) as flow from base {more} where len = {n})"
        above = n
    return sql + ", v as (" + " union all ".join(f"select * from v{n}" for n in range(1, order)) + ")"


GOLD = r"""
    raw as (select doc_id as doc, lang, unnest(regexp_split_to_array(text, '[.!?\n]+')) as s from documents where lang is not null),
    tok as (select lang, lower(r) as word, r as raw from (select lang, unnest(regexp_extract_all(s, '[\p{L}\p{N}]+')) as r from raw)),
    top as (select lang, word from (select lang, word, row_number() over (partition by lang order by count(*) desc, word) as r from tok group by 1, 2) where r <= 50),
    gold as (select tok.word, case when regexp_matches(raw, '\p{N}') then 'num' when top.word is not null then tok.lang || '_fn' when regexp_matches(raw, '^\p{Lu}') then tok.lang || '_cap' when length(raw) <= 4 then tok.lang || '_short' else tok.lang || '_long' end as tag
      from tok left join top on tok.lang = top.lang and tok.word = top.word)"""

ROLES = "r as (select conv_id, turn, 'b' || cast(cast(floor(log2(greatest(length(text), 1))) as integer) as varchar) as word, role as tag from conversations where text is not null and role is not null)"


#: The fixed two-tag model of the registry: transitions to A, to B and to the stop from A, from B and from the start.
_MOVES = {("A", "A"): 0.7, ("A", "B"): 0.2, ("A", "S"): 0.1, ("B", "A"): 0.3, ("B", "B"): 0.6, ("B", "S"): 0.1, ("I", "A"): 0.6, ("I", "B"): 0.4}
_LOG = {k: f"ln({p}::double)" for k, p in _MOVES.items()}


def _flows(arcs: str, to: str) -> str:
    """Tables ``{to}`` of every state's mass by last tag and next tags, by own arcs and with backing off, for ``arcs`` tagged by ``pa`` and ``pb``."""
    short = "array_to_string(string_split(v.hist, ' ')[2:], ' ')"
    return f"""
    {to}c as (select dest as hist, sum(mass * pa) as a, sum(mass * pb) as b from {arcs} group by 1),
    {to}g as (select hist, sum(k * pa) as a, sum(k * pb) as b from {arcs} group by 1),
    {to}d as (select {short} as hist, sum(flow / visits * coalesce(c.a, 0)) as a, sum(flow / visits * coalesce(c.b, 0)) as b from v left join {to}c c using (hist) where len = 2 and flow > 0 group by 1),
    {to}o as (select v.hist, v.len, visits / n as alpha, case when len = 2 then flow / nullif(visits, 0) else 0 end as f, case when v.hist = '<s>' then 1.0::double else 0 end as begin, coalesce(c.a, 0) + coalesce(d.a, 0) as a, coalesce(c.b, 0) + coalesce(d.b, 0) as b, coalesce(g.a, 0) as na, coalesce(g.b, 0) as nb, coalesce(s.k, 0) as ns
        from v cross join n left join {to}c c using (hist) left join {to}d d using (hist) left join {to}g g using (hist) left join stops s using (hist) where visits > 0),
    {to} as (select o.*, o.na + coalesce(o.f * l.na, 0) as ta, o.nb + coalesce(o.f * l.nb, 0) as tb, o.ns + coalesce(o.f * l.ns, 0) as ts from {to}o o left join {to}o l on o.len = 2 and l.hist = array_to_string(string_split(o.hist, ' ')[2:], ' '))"""


def fixed_model(name: str = "events") -> str:
    """Tables ``e`` (emissions of the fixed model), ``f0`` (arcs tagged by emissions alone), ``s0`` (flows), ``lo`` (logits), ``f1`` (arcs after one parallel step) and ``s1``."""
    to = lambda t: f"s.a / s.alpha * {_LOG['A', t]} + s.b / s.alpha * {_LOG['B', t]} + s.begin / s.alpha * {_LOG['I', t]}"
    ahead = lambda t: f"d.ta * {_LOG[t, 'A']} + d.tb * {_LOG[t, 'B']} + d.ts * {_LOG[t, 'S']}"
    return f"""{visits(name, 3, 3)}, n as (select visits as n from v where hist = '<s>'),
    voc as (select word, row_number() over (order by word) as j, count(*) over () as m from (select distinct word from a where word <> '</s>')),
    e as (select word, j / (m * (m + 1) / 2.0::double) as ea, (m + 1 - j) / (m * (m + 1) / 2.0::double) as eb from voc),
    stops as (select a.hist, use / visits as k from a join v using (hist) where word = '</s>'),
    f0 as (select a.hist, word, dest, use / visits as k, use / n as mass, ea, eb, ea / (ea + eb) as pa, eb / (ea + eb) as pb from a join v using (hist) join e using (word) cross join n),{_flows('f0', 's0')},
    lo as (select f.*, {to('A')} + ln(ea) + {ahead('A')} as la, {to('B')} + ln(eb) + {ahead('B')} as lb from f0 f join s0 s on s.hist = f.hist join s0 d on d.hist = f.dest),
    f1 as (select hist, word, dest, k, mass, ea, eb, 1 / (1 + exp(lb - la)) as pa, 1 / (1 + exp(la - lb)) as pb from lo),{_flows('f1', 's1')}"""


def bound(arcs: str, flows: str) -> str:
    """One row ``transition, emission, entropy`` of the lower bound a sentence."""
    mass = {"A": "a", "B": "b", "I": "begin"}
    moves = " + ".join(f"{mass[x]} * n{y.lower()} * {v}" for (x, y), v in _LOG.items())
    return f"select (select sum({moves}) from {flows}) as transition, sum(mass * (pa * ln(ea) + pb * ln(eb))) as emission, -sum(mass * (pa * ln(pa) + pb * ln(pb))) as entropy from {arcs}"


def estimator(name: str, kind: str) -> str:
    """Tables ``k(hist, word, k)``, ``ph(hist, dest, k)`` and ``held(hist, len)`` of a model of order 3 and cutoff 3."""
    if kind == "residual":
        return f"{visits(name, 3, 3)}, k as (select a.hist, word, use / visits as k from a join v using (hist)), ph as (select hist, array_to_string(string_split(hist, ' ')[2:], ' ') as dest, flow / visits as k from v where flow > 0), held as (select hist, len from st)"
    rows = f"""{kept(name, 3, 3)}, h as (select n, cnt, array_to_string(string_split(gram, ' ')[:-2], ' ') as hist, string_split(gram, ' ')[-1] as word from g where n >= 2),
        t as (select gram as hist, cnt as total from g where gram <> '</s>'), f as (select hist, count(*) as kinds from h group by 1), one as (select '' as hist, gram as word, cnt / (select sum(cnt) from g where n = 1 and gram <> '<s>') as k from g where n = 1 and gram <> '<s>')"""
    weight = {"leftover": "cnt / total", "absolute": "greatest(cnt - 0.5, 0) / total", "witten_bell": "cnt / (total + kinds)"}[kind]
    every = "" if kind == "leftover" else " union all select * from one"
    return f"""{rows}, k as (select hist, word, {weight} as k from h join t using (hist) join f using (hist){every}),
        ph as (select hist, array_to_string(string_split(hist, ' ')[2:], ' ') as dest, 1 - sum(k) as k from k where hist <> '' group by 1 having 1 - sum(k) > 1e-12{" and dest <> ''" if kind == 'leftover' else ''}),
        held as (select distinct hist, cast(n - 1 as integer) as len from h)"""


def logprob(name: str, kind: str, scored: str, key: str = "user_id") -> str:
    """Table ``sc(key, words, logprob, unseen)``: sequences scored by longest state and its chain of backing off."""
    return f"""{estimator(name, kind)},
        chain as (select hist, hist as anc, 1.0::double as p from held union all select hist, dest, k from ph union all select x.hist, y.dest, x.k * y.k from ph x join ph y on y.hist = x.dest),
        reach as (select chain.hist, word, sum(p * k) as p from chain join k on k.hist = chain.anc group by 1, 2),
        w as (select {key} as key, list_concat(list_concat(['<s>'], w), ['</s>']) as w from ({WORDS[scored]})),
        pos as (select key, i, w[i] as word, w from (select key, w, unnest(range(2, len(w) + 1)) as i from w)),
        tried as (select key, i, word, array_to_string(w[i - l:i - 1], ' ') as hist, l from pos, (select unnest([1, 2]) as l) where l <= i - 1),
        best as (select key, i, word, arg_max(tried.hist, l) as hist from tried join held on held.hist = tried.hist group by 1, 2, 3),
        sc as (select key, count(*) as words, sum(ln(p)) as logprob, cast(sum(case when p is null then 1 else 0 end) as bigint) as unseen from best left join reach using (hist, word) group by 1)"""
