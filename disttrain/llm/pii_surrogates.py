"""Surrogates for personal data, in SQL functions only.

Detected mentions are brought to a canonical entity (addresses in lower case, the digits of numbers,
single name words), the entity gets a keyed replacement of the same type, and the
replacement is written in the format of each mention: digits stay digits, letters keep case and
script, groups and separators stay, card numbers and bank accounts keep right check digits right,
given names keep the gender their title shows.  A surrogate depends on key, type and entity
alone, so one entity is replaced alike everywhere, however it is spelt.  Names are found after a
title; every other mention of their words in the document is replaced with them.  Over the whole
corpus no two entities of a type share a surrogate and none is an entity that occurs; losers of
such a clash move to their next candidate, which from the fifth on is longer, so that a full
space of short entities widens instead of failing.

Defined cases: null text stays null, empty stays empty; a document without entities
is unchanged; rows that repeat, in doc_id, text or both, are replaced each by its own text.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .storage import discard, settle

#: Fixed titles that show a gender (or none), in Latin and Cyrillic script.
TITLES = {"m": ("Mr", "Herr", "Señor", "Monsieur", "Господин"), "f": ("Mrs", "Ms", "Miss", "Frau", "Señora", "Madame", "Mme", "Госпожа"), "u": ("Dr", "Prof")}
#: Fixed particles that stand between the words of a name.
PARTICLES = ("von", "van", "der", "den", "de", "del", "la", "di", "da")
_TITLE = "|".join(t for ts in TITLES.values() for t in ts)
_INITIALS = "".join(sorted({t[0] for ts in TITLES.values() for t in ts}))
_TITLES = rf"(?:(?:{_TITLE})\.? ){{1,3}}"
_WORD = r"\p{Lu}\p{Ll}+(?:[-'’]\p{Lu}\p{Ll}+)*"
_HEX = "[0-9A-Fa-f]{1,4}"

#: Type, pattern of the entity.  The first pattern that matches at a place wins, the late ones last.
PATTERNS = {
    "email": r"(?<![\p{L}\p{N}._%+-])[\p{L}\p{N}._%+-]+@[\p{L}\p{N}-]+(?:\.[\p{L}\p{N}-]+)*\.\p{L}{2,}",
    "secret": r"\b(?=[0-9a-f]*[0-9])[0-9a-f]{32,}\b|\b(?:AKIA[0-9A-Z]{16}|gh[pousr]_[0-9A-Za-z]{36}|sk-[0-9A-Za-z]{20,})\b",
    "iban": r"\b[A-Z]{2}[0-9]{2}(?: ?[0-9A-Z]{4}){3,7}(?: ?[0-9A-Z]{1,3})?\b",
    "ip6": rf"(?<![0-9A-Za-z:.])(?=[0-9A-Fa-f:]*[0-9])(?:(?:{_HEX}:){{7}}{_HEX}|(?:{_HEX}:){{1,6}}(?::{_HEX}){{1,6}}|::(?:{_HEX}:){{0,6}}{_HEX})(?![0-9A-Za-z:])",
    "ip": r"(?<![0-9.])(?:(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])\.){3}(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])(?![0-9]|\.[0-9])",
    "phone": r"(?<![0-9A-Za-z])(?:\+|00)[1-9][0-9]{0,2}[ .-]?(?:\([0-9]{1,4}\)[ .-]?)?[0-9]{2,4}(?:[ .-]?[0-9]{2,4}){1,4}(?![0-9])|(?<![0-9A-Za-z])\([0-9]{3}\) ?[0-9]{3}-[0-9]{4}(?![0-9])|(?<![0-9A-Za-z.,+/-])0[1-9][0-9]{1,4}[ /-][0-9]{5,8}(?![0-9A-Za-z]|[.,-][0-9])",
    "ssn": r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "card": r"(?<![0-9A-Za-z])(?:[0-9]{13,19}|[0-9]{4}(?:[ -][0-9]{4}){3})(?![0-9A-Za-z])",
    "name": rf"\b(?=[{_INITIALS}]){_TITLES}{_WORD}(?: (?:(?:{'|'.join(PARTICLES)}) ){{0,2}}{_WORD})?",
}
_LATE = ("ip", "ssn")
#: All but the late patterns begin where no letter or digit precedes, which is asked once a place.
_ANY = r"(?U)(?<![\p{L}\p{N}_])(?:" + "|".join(f"(?:{p})" for k, p in PATTERNS.items() if k not in _LATE) + ")|" + "|".join(f"(?:{PATTERNS[k]})" for k in _LATE)
#: Text without any of these holds no entity: each pattern needs one of them.  A run of 32 hexadecimal
#: characters may have no two digits side by side, and an address may have one digit an octet.
_HINT = rf"(?U)[0-9]{{2}}|[0-9]\.[0-9]|[0-9A-Fa-f]?::?[0-9A-Fa-f]|[0-9a-f]{{32}}|@|AKIA|gh[pousr]_|sk-|\b(?=[{_INITIALS}])(?:{_TITLE})\.? "
#: Country calling codes of one and two digits; the others have three.
_CALLING = "1|7|2[07]|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58]"

_LATIN = ("ba", "de", "ki", "lo", "mu", "na", "re", "si", "to", "va", "fe", "go", "hi", "ju", "ko", "la")
_CYRILLIC = ("ба", "де", "ки", "ло", "му", "на", "ре", "си", "то", "ва", "фе", "го", "хи", "ду", "ко", "ла")
#: Candidates of an entity before its surrogates get longer, and the most rounds of moving on.
_SAME, _ROUNDS = 4, 100


def _quoted(s: str) -> str:
    return "'" + s.replace("\\", "\\\\").replace("'", "\\'") + "'"


def _bind(name: str, value: str, body: str) -> str:
    """A one-element array binds what a lambda reads, so that it is evaluated once."""
    return f"transform(array({value}), {name} -> {body})[0]"


def kind_of(entity: str) -> str:
    """SQL for the type of a mention; what no pattern matches is another mention of a known name."""
    tests = " ".join(f"when rlike({entity}, {_quoted('(?U)^(?:' + p + ')$')}) then '{k}'" for k, p in PATTERNS.items())
    return f"case {tests} else 'bare' end"


def _digits(e: str) -> str:
    return f"regexp_replace({e}, '[^0-9]', '')"


def canonical(k: str, e: str) -> str:
    """SQL for what all spellings of an entity have in common."""
    return f"case when {k} in ('email', 'ip6') then lower({e}) when {k} = 'iban' then replace({e}, ' ', '') when {k} = 'phone' then concat(if(rlike({e}, '^([+]|00)'), '+', ''), regexp_replace({_digits(e)}, '^00', '')) when {k} in ('ssn', 'card') then {_digits(e)} else {e} end"


def _pick(h: str, i: str, n: int) -> str:
    """A number below ``n`` from hexadecimal place ``i`` of a digest of 256 places."""
    return f"(cast(conv(substr({h}, pmod(4 * ({i}), 252) + 1, 4), 16, 10) as int) % {n})"


def _char(low: int, at: str) -> str:
    if low < 128:
        return f"char({low} + {at})"
    return f"decode(unhex(lpad(hex({low} + {at}), 4, '0')), 'utf-16be')"


def _mapped(e: str, h: str, hexadecimal: bool = False) -> str:
    """Character by character: digits to digits, letters to letters of the same case and script, the rest as it is."""
    ranges = [("0-9", 48, 10), ("A-Z", 65, 26), ("a-z", 97, 26), ("А-Я", 0x410, 32), ("а-я", 0x430, 32), ("Α-Ρ", 0x391, 17), ("α-ρ", 0x3B1, 17), ("一-龥", 0x4E00, 20000), ("ぁ-ゖ", 0x3041, 80), ("ァ-ヶ", 0x30A1, 80), ("ا-ي", 0x628, 19)]
    first = [f"when rlike(c, '[0-9a-f]') then substr('0123456789abcdef', {_pick(h, 'i', 16)} + 1, 1)"] if hexadecimal else []
    tests = " ".join(first + [f"when rlike(c, '[{r}]') then {_char(low, _pick(h, 'i', n))}" for r, low, n in ranges])
    return f"array_join(transform(split({e}, ''), (c, i) -> case {tests} else c end), '')"


def _luhn(e: str) -> str:
    """SQL for the check sum of a card number, 0 where it is right."""
    return f"aggregate(transform(split(reverse({e}), ''), (c, i) -> if(i % 2 = 0, int(c), int(int(c) * 2 / 10) + (int(c) * 2) % 10)), 0, (a, x) -> a + x) % 10"


def _mod97(e: str) -> str:
    """SQL for a bank account's remainder, 1 where its check digits are right: country and check digits last, letters as 10 to 35."""
    return f"aggregate(split(concat(substr({e}, 5), substr({e}, 1, 4)), ''), 0, (a, c) -> if(rlike(c, '[0-9]'), (a * 10 + int(c)) % 97, (a * 100 + ascii(c) - 55) % 97))"


def _syllables(h: str, script: str, start: int, n: str) -> str:
    one = f"get(if({script}, array{_CYRILLIC!r}, array{_LATIN!r}), {_pick(h, f'{start} + j', 16)})"
    return f"array_join(transform(sequence(1, {n}), j -> {one}), '')"


def surrogate(k: str, c: str, attempt: str, key: str) -> str:
    """SQL for the canonical surrogate of an entity: key, type, entity and attempt decide.

    ``g`` and ``s`` are given names (with a gender after a bar) and surnames.
    """
    seed = f"concat_ws(':', {_quoted(key)}, k, cast(t as string), e)"
    digest = f"concat(sha2({seed}, 512), sha2(concat({seed}, '+'), 512))"
    more = f"greatest(t - {_SAME - 1}, 0)"
    # Further digits, letters or hexadecimal characters once the first candidates are used up.
    longer = lambda alphabet: f"array_join(transform(slice(sequence(0, {more}), 2, {more}), j -> substr('{alphabet}', {_pick('h', '40 + j', len(alphabet))} + 1, 1)), '')"
    numbers, letters, hexes = longer("0123456789"), longer("abcdefghijklmnopqrstuvwxyz"), longer("0123456789abcdef")
    code = f"regexp_extract(substr(e, 2), '^({_CALLING}|[0-9]{{3}})', 1)"
    # The calling code stays where at least four digits follow it.
    kept = _bind("p", code, "if(length(e) - 1 - length(p) >= 4, p, '')")
    abroad = _bind("q", kept, f"concat('+', q, {_mapped('substr(e, 2 + length(q))', 'h')})")
    local = f"if(e like '0%', concat('0', {_mapped('substr(e, 2)', 'h')}), {_mapped('e', 'h')})"
    phone = f"if(e like '+%', {abroad}, {local})"
    unchecked = "concat(substr(m, 1, length(m) - 1), '0')"
    checked = f"concat(substr(m, 1, length(m) - 1), cast((10 - ({_luhn(unchecked)})) % 10 as string))"
    card = _bind("m", _mapped("e", "h"), f"if({_luhn('e')} = 0, {checked}, m)")
    unchecked = "concat(substr(m, 1, 2), '00', substr(m, 5))"
    checked = f"concat(substr(m, 1, 2), lpad(cast(98 - {_mod97(unchecked)} as string), 2, '0'), substr(m, 5))"
    account = _bind("m", f"concat(substr(e, 1, 2), {_mapped('substr(e, 3)', 'h')}, {numbers})", f"if({_mod97('e')} = 1, {checked}, m)")
    octets = ", ".join(["cast(1 + " + _pick("h", "0", 223) + " as string)"] + ["cast(" + _pick("h", str(j), 255) + " as string)" for j in (1, 2, 3)])
    groups = "array_join(transform(sequence(0, 7), j -> lower(hex(" + _pick("h", "j", 65535) + " + 1))), ':')"
    script = "rlike(e, '[А-Яа-я]')"
    ending = f"case when e like '%|f' then if({script}, 'на', 'na') when e like '%|m' then if({script}, 'р', 'r') else if({script}, 'н', 'n') end"
    # A hyphenated name stays one.
    hyphen = f"if(e like '%-%', concat('-', {_syllables('h', script, 20, '2')}), '')"
    user, host = "split_part(e, '@', 1)", "regexp_replace(split_part(e, '@', 2), '[.][^.]+$', '')"
    token = _bind("p", "regexp_extract(e, '^(AKIA|gh[pousr]_|sk-)', 1)", f"concat(p, {_mapped('substr(e, 1 + length(p))', 'h')})")
    cases = {
        "email": f"concat({_mapped(user, 'h')}, {letters}, '@', {_mapped(host, 'substr(h, 129)')}, regexp_extract(e, '[.][^.]+$', 0))",
        "secret": f"if(rlike(e, '^[0-9a-f]+$'), concat({_mapped('e', 'h', True)}, {hexes}), {token})",
        "ip": f"concat_ws('.', {octets})",
        "ip6": f"if(length(replace(e, ':', '')) >= 16, {_mapped('e', 'h', True)}, {groups})",
        "iban": account,
        "phone": f"concat({phone}, {numbers})",
        "card": card,
        "g": f"concat({_syllables('h', script, 0, f'3 + {more}')}, {ending}, {hyphen})",
        "s": f"concat({_syllables('h', script, 0, f'5 + {more}')}, {hyphen})",
    }
    tests = " ".join(f"when '{name}' then {v}" for name, v in cases.items())
    inner = f"case k {tests} else concat({_mapped('e', 'h')}, {numbers}) end"
    return _bind("e", c, _bind("k", k, _bind("t", attempt, _bind("h", digest, inner))))


def _filled(e: str, s: str) -> str:
    """The digits of ``s`` in the places of the digits of a mention; what is left over follows."""
    at = f"length({_digits(f'substr({e}, 1, i + 1)')})"
    return f"concat(array_join(transform(split({e}, ''), (c, i) -> if(rlike(c, '[0-9]'), substr({s}, {at}, 1), c)), ''), substr({s}, 1 + length({_digits(e)})))"


def rendered(k: str, e: str, s: str) -> str:
    """SQL for a canonical surrogate in the format of a mention."""
    whole = _bind("z", f"replace({s}, '+', '')", f"if(rlike({e}, '^00'), concat('00', {_filled(f'substr({e}, 3)', 'z')}), {_filled(e, 'z')})")
    cased = _bind("y", f"split({e}, '')", f"array_join(transform(split({s}, ''), (c, i) -> if(rlike(coalesce(get(y, i), ''), '\\\\p{{Lu}}'), upper(c), c)), '')")
    return f"case when {k} = 'phone' then {whole} when {k} in ('ssn', 'card') then {_filled(e, s)} when {k} in ('email', 'ip6') then {cased} when {k} = 'iban' and {e} like '% %' then regexp_replace({s}, '(.{{4}})(?=.)', '$1 ') else {s} end"


_FEMALE, _MALE = (f"'^(?:{'|'.join(TITLES[g])})(?:[.]| )'" for g in "fm")


def _words(e: str) -> str:
    """SQL for the capitalised words of a titled name."""
    return f"regexp_extract_all(regexp_replace({e}, {_quoted('(?U)^' + _TITLES)}, ''), {_quoted('(?U)' + _WORD)}, 0)"


def with_entities(docs: DataFrame) -> DataFrame:
    """``docs`` with ``__any``, the pattern of the document, and ``__found``, its mentions as ``x`` (text), ``k`` (type) and ``es`` (entities of type ``k`` and canonical form ``c``)."""
    own = docs.columns
    none = F.expr("cast(array() as array<string>)")
    first = F.coalesce(F.when(F.col("text").rlike(_HINT), F.regexp_extract_all("text", F.lit(_ANY), F.lit(0))), none)
    titled = f"filter(__first, x -> rlike(x, {_quoted('(?U)^' + _TITLES)}))"
    gender = f"case when rlike(x, {_FEMALE}) then 'f' when rlike(x, {_MALE}) then 'm' else 'u' end"
    people = f"flatten(transform({titled}, x -> transform({_words('x')}, (w, i) -> named_struct('w', w, 'r', if(i = size({_words('x')}) - 1, 's', 'g'), 'g', {gender}))))"
    docs = docs.select(*(F.col(f"`{c}`") for c in own), first.alias("__first"))
    docs = docs.withColumn("__people", F.expr(people))
    # Longer words come first, so that a hyphenated name is met whole.
    names = "array_join(transform(reverse(array_sort(transform(array_distinct(transform(__people, p -> p.w)), w -> named_struct('n', length(w), 'w', w)))), z -> z.w), '|')"
    known = f"concat({_quoted(_ANY + r'|\b(?:')}, {names}, {_quoted(r')\b')})"
    docs = docs.withColumn("__any", F.expr(f"if(size(__people) = 0, {_quoted(_ANY)}, {known})"))
    mentions = F.when(F.size("__people") == 0, F.col("__first")).otherwise(F.regexp_extract_all("text", F.col("__any"), F.lit(0)))
    docs = docs.withColumn("__mentions", mentions)
    # A given name has the gender that any title in the document gives it.
    sex = lambda w: f"case when exists(__people, p -> p.w = {w} and p.g = 'f') then 'f' when exists(__people, p -> p.w = {w} and p.g = 'm') then 'm' else 'u' end"
    word = lambda w, role: f"named_struct('k', {role}, 'c', if({role} = 's', lower({w}), concat(lower({w}), '|', {sex(w)})))"
    bare = "if(exists(__people, p -> p.w = x and p.r = 's'), 's', 'g')"
    role = f"if(i = size({_words('x')}) - 1, 's', 'g')"
    entities = f"case k when 'name' then transform({_words('x')}, (w, i) -> {word('w', role)}) when 'bare' then array({word('x', bare)}) else array(named_struct('k', k, 'c', {canonical('k', 'x')})) end"
    mention = _bind("k", kind_of("x"), f"named_struct('x', x, 'k', k, 'es', {entities})")
    found = f"transform(__mentions, x -> {mention})"
    return docs.select(*(F.col(f"`{c}`") for c in own), "__any", F.expr(found).alias("__found"))


def clash_overrides(entities: DataFrame, key: str) -> DataFrame:
    """``k, c, attempt`` for the entities ``entities(k, c)`` whose first surrogate another entity has, or that is an entity itself."""
    plain = F.expr("if(k = 'g', substring_index(c, '|', 1), c)")
    fresh = F.expr(surrogate("k", "c", "attempt", key))
    every = settle(entities.select("k", "c").distinct().withColumn("attempt", F.lit(0)).withColumn("s", fresh))
    names = settle(every.select("k", plain.alias("s")).distinct())
    for _ in range(_ROUNDS):
        held = every.groupBy("k", "s").agg(F.min(F.struct("attempt", "c")).alias("m"), F.count("*").alias("n")).where("n > 1").select("k", "s", F.col("m.c").alias("holder"))
        lost = every.join(held, ["k", "s"]).where("c <> holder").select("k", "c")
        lost = settle(lost.unionByName(every.join(names, ["k", "s"], "left_semi").select("k", "c")).distinct().withColumn("lost", F.lit(1)))
        if lost.isEmpty():
            discard(lost, names)
            return every.where("attempt > 0").select("k", "c", "attempt")
        moved = every.join(lost, ["k", "c"], "left").select("k", "c", "s", "lost", (F.col("attempt") + F.coalesce("lost", F.lit(0))).alias("attempt"))
        before, every = every, settle(moved.select("k", "c", "attempt", F.when(F.col("lost") == 1, fresh).otherwise(F.col("s")).alias("s")))
        discard(before, lost)
    raise RuntimeError(f"surrogates did not become distinct in {_ROUNDS} rounds")


def replace_personal_data(docs: DataFrame, key: str) -> DataFrame:
    """``docs`` with surrogates in ``text``, and ``n_entities`` and ``entity_types``."""
    own = [c for c in docs.columns if c not in ("n_entities", "entity_types")]
    found = with_entities(docs.select(*(F.col(f"`{c}`") for c in own)))
    # Documents are named by their text: equal texts have equal entities.
    # An outer explode: a filter on the mentions would be moved below their making and make them once more.
    seen = found.select(F.xxhash64("text").alias("__text"), F.explode_outer(F.expr("array_distinct(flatten(transform(__found, f -> f.es)))")).alias("e"))
    seen = settle(seen.where("e is not null").select("__text", "e.k", "e.c").distinct())
    moved = clash_overrides(seen, key)
    none = F.expr("cast(map() as map<string, int>)")
    if moved.isEmpty():
        found = found.withColumn("__moved", none)
    else:
        # Rare: only documents that hold a moved entity have a row here.
        maps = settle(seen.join(moved, ["k", "c"]).groupBy("__text").agg(F.map_from_entries(F.collect_set(F.struct(F.concat_ws(":", "k", "c"), "attempt"))).alias("__moved")))
        found = found.join(maps, F.xxhash64("text") == maps["__text"], "left").withColumn("__moved", F.coalesce("__moved", none))
    # Names here must not be those that ``surrogate`` binds.
    new = lambda o: surrogate(f"{o}.k", f"{o}.c", f"coalesce(element_at(__moved, concat({o}.k, ':', {o}.c)), 0)", key)
    titlecase = lambda s: f"array_join(transform(split({s}, '-'), p -> initcap(p)), '-')"
    # Surrogate words go between the title, particles and spaces, which stay.
    title = f"regexp_extract(f.x, {_quoted('(?U)^' + _TITLES)}, 0)"
    rest = f"regexp_replace(f.x, {_quoted('(?U)^' + _TITLES)}, '')"
    parts = f"split({rest}, {_quoted('(?U)' + _WORD)}, -1)"
    named = _bind("g", f"transform(f.es, o -> {titlecase(new('o'))})", f"concat({title}, array_join(zip_with({parts}, g, (u, v) -> concat(u, coalesce(v, ''))), ''))")
    put = f"case f.k when 'name' then {named} when 'bare' then {titlecase(new('f.es[0]'))} else {_bind('s', new('f.es[0]'), rendered('f.k', 'f.x', 's'))} end"
    found = found.withColumn("__new", F.expr(f"transform(__found, f -> {put})"))
    between = F.split("text", F.col("__any"), -1)
    text = F.when(F.size("__found") == 0, F.col("text")).otherwise(F.array_join(F.zip_with(between, "__new", lambda p, s: F.concat(p, F.coalesce(s, F.lit("")))), ""))
    types = F.expr("array_sort(array_distinct(transform(__found, f -> if(f.k = 'bare', 'name', f.k))))")
    return found.select(*(text.alias("text") if c == "text" else F.col(f"`{c}`") for c in own), F.size("__found").alias("n_entities"), types.alias("entity_types"))


def detect(text: Column) -> Column:
    """Mentions of a text that no other mention is needed to see, in order."""
    none = F.expr("cast(array() as array<string>)")
    return F.when(text.rlike(_HINT), F.regexp_extract_all(text, F.lit(_ANY), F.lit(0))).otherwise(none)
