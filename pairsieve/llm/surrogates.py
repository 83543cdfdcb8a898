"""Personal data replaced by keyed, type-consistent surrogates, with DataFrame functions only.

Detected are e-mail and IPv4 addresses, telephone, card, account (IBAN) and social
security numbers, and person names after a title or by a known first name (Latin and
Cyrillic script, also in capitals).  A name that has been detected is then replaced wherever
its document repeats it: untitled, in capitals, by surname or by first name alone.

Mentions are resolved to entities within their document: a surname or first name alone belongs
to the first full name of the document that has it and does not contradict the
mention's title; "+1 (743) 555-3824" and "743-555-3824" are one number.  A surrogate is made
from SHA-256 of a secret key, the type and the entity's normal form, so an entity gets
the same surrogate in every document and in each spelling.  It keeps type and format:
lengths, separators, letter case, the country code of a telephone or account number, the
first digit of a card number and its Luhn check, IBAN check digits, valid octets, the
top-level domain, a person's title, gender and script.  An entity has one gender: that of
most of its titles in the corpus, else of its first name, else one drawn from its hash.

Distinctness is checked over the corpus: an entity whose surrogate is also another
entity's, or is itself an entity of the corpus, takes the next attempt (a number that is
hashed too) until none collides (or ``MOST_TRIES`` are spent, which only a format with
fewer free values than entities does).  Only those exceptions, and persons whose titles speak
against their name, are joined to documents; all other documents are rewritten by a map.

Edge cases: null text stays null, empty stays empty, a text without entities is
unchanged; repeated rows are rewritten alike, rows with a null or repeated doc_id each by
itself; an empty table gives an empty result; a column of the input that has an output's name
is left out.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.llm.common import materialise, small

# Titles and first names by gender and script, syllables of surnames.
TITLES = {"m": ["Mr", "Sir", "Herr", "Señor", "Monsieur", "господин"], "f": ["Mrs", "Ms", "Miss", "Madam", "Frau", "Señora", "Madame", "госпожа"], "": ["Dr", "Prof"]}
FIRST = {
    ("m", "latin"): ["James", "John", "Robert", "Michael", "William", "David", "Richard", "Thomas", "Charles", "Daniel", "Hans", "Peter", "Pierre", "Carlos", "José"],
    ("f", "latin"): ["Mary", "Patricia", "Jennifer", "Linda", "Elizabeth", "Barbara", "Susan", "Jessica", "Sarah", "Karen", "Anna", "Maria", "Claire", "Carmen", "Greta"],
    ("m", "cyrillic"): ["Иван", "Пётр", "Сергей", "Алексей", "Дмитрий", "Николай", "Михаил", "Андрей"],
    ("f", "cyrillic"): ["Анна", "Мария", "Ольга", "Елена", "Наталья", "Ирина", "Татьяна", "Светлана"],
}
SYLLABLES = {"latin": ["bar", "cal", "den", "fer", "gan", "hol", "kin", "lor", "man", "nor", "par", "rin", "sel", "tor", "val", "wen"], "cyrillic": ["бар", "вел", "гор", "дан", "жар", "кол", "лев", "мир", "нов", "пет", "рог", "сел", "тар", "фор", "хар", "чер"]}

NAME = r"\p{Lu}[\p{L}'-]+"
_titles = "|".join(x for ts in TITLES.values() for t in ts for x in (t, t.upper()))
_firsts = "|".join(x for ns in FIRST.values() for n in ns for x in (n, n.upper()))
#: Attempts after which an entity whose format has no free value left (few octets or digits) keeps a surrogate that another one has.
MOST_TRIES = 60
#: Each form starts where a run of its characters starts, so that a long run is tried once.
PATTERN = "|".join(
    [
        r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}",
        r"(?<![\w+])\+\d{1,3}[ .-]?\(?\d{2,4}\)?(?:[ .-]?\d{2,4}){2,4}(?!\d)",
        r"(?<![\w.])\d{1,3}(?:\.\d{1,3}){3}(?![\w]|\.\d)",
        r"(?<![\w-])\d{3}-\d{2}-\d{4}(?![\w-])",
        r"(?<!\w)\(\d{3}\) ?\d{3}-\d{4}(?!\d)",
        r"(?<![\w.-])\d{3}[.-]\d{3}[.-]\d{4}(?![\w-])",
        r"(?<![\w.-])\d(?:[ -]?\d){12,18}(?!\w)",
        r"(?<!\w)[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?!\w)",
        rf"(?<![\p{{L}}\p{{N}}_])(?=[\p{{Lu}}г])(?:(?:{_titles})\.? {NAME}(?: {NAME})?|(?:{_firsts}) {NAME})(?!\p{{L}})",
    ]
)


def _sql(text: str) -> str:
    return "'" + text.replace("\\", "\\\\").replace("'", "\\'") + "'"


def _words(items: list[str]) -> str:
    return "array(" + ", ".join(map(_sql, items)) + ")"


def _byte(h: str, at: str) -> str:
    """The byte of hexadecimal ``h`` at place ``at``, places wrapping after 60 bytes."""
    return f"cast(conv(substr({h}, 1 + 2 * (({at}) % 60), 2), 16, 10) as int)"


def _masked(m: str, h: str, places: str = "[A-Za-z0-9]") -> str:
    """Digits and letters of ``m`` replaced by others of the same kind, by their place among these; the first digit stays other than 0."""
    place = f"(length(regexp_replace(substr({m}, 1, i + 1), '[^A-Za-z0-9]', '')) - 1)"
    x = _byte(h, place)
    return (
        f"array_join(transform(split({m}, ''), (c, i) -> case when not (c rlike '^{places}$') then c "
        f"when c between '0' and '9' then cast(if(c <> '0' and {place} = 0, 1 + {x} % 9, {x} % 10) as string) "
        f"when c between 'a' and 'z' then chr(97 + {x} % 26) when c between 'A' and 'Z' then chr(65 + {x} % 26) else c end), '')"
    )


def _kind(m: str) -> str:
    return (
        f"case when {m} like '%@%' then 'email' when {m} rlike '^[0-9]{{1,3}}([.][0-9]{{1,3}}){{3}}$' then 'ip' "
        f"when {m} rlike '^[A-Z]{{2}}[0-9]{{2}}' then 'iban' when {m} rlike '^[0-9]{{3}}-[0-9]{{2}}-[0-9]{{4}}$' then 'ssn' "
        f"when {m} rlike '^[0-9]{{3}}[.-][0-9]{{3}}[.-][0-9]{{4}}$' then 'phone' when {m} rlike '^[0-9]' then 'card' when {m} rlike '^[+(]' then 'phone' else 'person' end"
    )


_TITLE = f"^({_titles})[.]? "
#: What a repeated name stands between.
BEFORE, AFTER = r"(?<![\p{L}\p{N}_@.-])", r"(?![\p{L}\p{N}_@-])"


_COUNTRY = "^[+](1|7|[2-9][0-9])?"


def _normal(m: str, t: str) -> str:
    """The form in which spellings of an entity agree (a person's is that of :func:`_resolved`)."""
    national = f"regexp_replace(regexp_replace({m}, '{_COUNTRY}', ''), '[^0-9]', '')"
    return (
        f"case {t} when 'email' then lower({m}) when 'ip' then {m} when 'person' then lower({_bare(m)}) "
        f"when 'iban' then replace({m}, ' ', '') when 'phone' then if({national} rlike '^0*$', {national}, ltrim('0', {national})) else regexp_replace({m}, '[^0-9]', '') end"
    )


def _bare(m: str) -> str:
    """A person's mention without title."""
    return f"regexp_replace({m}, {_sql(_TITLE)}, '')"


def _titled(m: str) -> str:
    """Gender of the title of a mention, or empty."""
    title = f"lower(rtrim('. ', regexp_extract({m}, {_sql(_TITLE)}, 0)))"
    return f"case {' '.join(f'when {title} in ({_list(TITLES[g])}) then {_sql(g)}' for g in 'mf')} else '' end"


def _list(items: list[str]) -> str:
    return ", ".join(_sql(x.lower()) for x in items)


def _named(n: str) -> str:
    """Gender of the first name of a normal form, or empty."""
    first = f"split({n}, ' ')[0]"
    return f"case {' '.join(f'when {first} in ({_list([x for (g2, _), v in FIRST.items() if g2 == g for x in v])}) then {_sql(g)}' for g in 'mf')} else '' end"


def _mentions(docs: DataFrame) -> DataFrame:
    """``docs`` with __p, the document's own pattern, __m, its matches, __full, its full names in lower case."""
    raw = F.expr(f"if(text rlike {_sql(PATTERN)}, {found()}, cast(array() as array<string>))")
    people = F.expr(f"transform(filter(__raw, m -> {_kind('m')} = 'person'), m -> {_bare('m')})")
    out = docs.withColumn("__raw", raw).withColumn("__who", people)
    full = "array_distinct(filter(__who, x -> x like '% %'))"
    parts = f"array_distinct(concat({full}, transform({full}, x -> split(x, ' ')[1]), transform({full}, x -> split(x, ' ')[0]), filter(__who, x -> not x like '% %')))"
    names = f"array_join(array_distinct(concat({parts}, transform({parts}, x -> upper(x)))), '|')"
    own = f"concat({_sql(PATTERN + '|' + BEFORE + f'(?:(?:{_titles})[.]? )?(?:')}, {names}, {_sql(')' + AFTER)})"
    out = out.withColumns({"__p": F.expr(f"if(size(__who) > 0, {own}, {_sql(PATTERN)})"), "__full": F.expr(f"transform({full}, x -> lower(x))")})
    return out.withColumn("__m", F.expr("if(size(__who) > 0, regexp_extract_all(text, __p, 0), __raw)")).drop("__who")


def _resolved() -> str:
    """SQL array of struct(m, t, n, g) of the mentions: what, type, entity, gender of the title."""
    a = f"transform(__m, m -> struct(m, {_kind('m')} as t))"
    b = f"transform({a}, e -> struct(e.m as m, e.t as t, {_normal('e.m', 'e.t')} as r, if(e.t = 'person', {_titled('e.m')}, '') as g))"
    # gender of a full name in this document: of a title it bears, else of its first name
    told = lambda g: f"exists(__raw, p -> {_titled('p')} = '{g}' and lower({_bare('p')}) = f)"
    gender = f"case when {told('f')} then 'f' when {told('m')} then 'm' else {_named('f')} end"
    fits = f"(e.g = '' or {gender} in ('', e.g))"
    last = f"filter(__full, f -> substring_index(f, ' ', -1) = e.r and {fits})"
    first = f"filter(__full, f -> e.g = '' and substring_index(f, ' ', 1) = e.r)"
    alone = f"if(exists(__full, f -> substring_index(f, ' ', -1) = e.r), concat(e.r, '/', e.g), e.r)"
    entity = f"case when e.t <> 'person' or e.r like '% %' then e.r else coalesce(get({last}, 0), get({first}, 0), {alone}) end"
    return f"transform({b}, e -> struct(e.m as m, e.t as t, {entity} as n, e.g as g))"


def _luhn(d: str) -> str:
    """Sum of the Luhn check of the digits ``d``."""
    return f"aggregate(transform(split(reverse({d}), ''), (c, i) -> coalesce(try_cast(c as int), 0) * (1 + i % 2)), 0L, (s, v) -> s + v div 10 + v % 10)"


def _card() -> str:
    keep = f"concat(substr(x.m, 1, 1), substr({_masked('x.m', 'x.h')}, 2))"
    digits = lambda s: f"regexp_replace({s}, '[^0-9]', '')"
    # the last digit makes the check sum of a valid number valid again
    fixed = f"transform(array({keep}), s -> concat(substr(s, 1, length(s) - 1), cast((10 - {_luhn('concat(substr(' + digits('s') + ', 1, length(' + digits('s') + ') - 1), chr(48))')} % 10) % 10 as string)))[0]"
    return f"if({_luhn(digits('x.m'))} % 10 = 0, {fixed}, {keep})"


def _iban() -> str:
    body = _masked("substr(x.m, 5)", "x.h")
    value = lambda s: f"aggregate(split({s}, ''), 0, (r, c) -> case when c between '0' and '9' then (r * 10 + cast(c as int)) % 97 when c between 'A' and 'Z' then (r * 100 + ascii(c) - 55) % 97 else r end)"
    return f"transform(array({body}), s -> concat(substr(x.m, 1, 2), lpad(cast(98 - {value('concat(s, substr(x.m, 1, 2), chr(48), chr(48))')} as string), 2, '0'), s))[0]"


def _email(key: str) -> str:
    domain = "substr(x.m, instr(x.m, '@') + 1)"
    top = f"regexp_extract({domain}, '[.][A-Za-z]+$', 0)"
    host = f"substr({domain}, 1, length({domain}) - length({top}))"
    h = f"concat(sha2(concat({_sql(key)}, '|domain|', lower({domain}), '|', x.k), 256), sha2(concat({_sql(key)}, '|domain2|', lower({domain}), '|', x.k), 256))"
    return f"concat({_masked('substr(x.m, 1, instr(x.m, chr(64)) - 1)', 'x.h')}, '@', {_masked(host, h)}, {top})"


def _person() -> str:
    title = f"regexp_extract(x.m, {_sql(_TITLE)}, 0)"
    rest = _bare("x.m")
    cyrillic = f"x.n rlike {_sql('[' + chr(0x400) + '-' + chr(0x4FF) + ']')}"
    pick = lambda items, at: f"{_words(items)}[{_byte('x.h', str(at))} % {len(items)}]"
    both = lambda script: f"if(x.g = 'f', {pick(FIRST['f', script], 0)}, {pick(FIRST['m', script], 0)})"
    surname = lambda script: f"initcap(array_join(transform(sequence(1, 4 + x.k), (j, i) -> {_words(SYLLABLES[script])}[{_byte('x.h', 'i + 1')} % 16]), ''))"
    first = f"if({cyrillic}, {both('cyrillic')}, {both('latin')})"
    last = f"if({cyrillic}, {surname('cyrillic')}, {surname('latin')})"
    # a mention is a full name, or the first name or the surname of one
    made = f"case when {rest} like '% %' then concat({first}, ' ', {last}) when x.n like '% %' and lower({rest}) = substring_index(x.n, ' ', 1) and lower({rest}) <> substring_index(x.n, ' ', -1) then {first} else {last} end"
    return f"concat({title}, if({rest} = upper({rest}), upper({made}), {made}))"


def _phone() -> str:
    """Digits by their place from the end, so that spellings with and without a country code agree."""
    after = "(length(regexp_replace(substr(x.m, i + 1), '[^0-9]', '')) - 1)"
    digit = f"cast(if({after} = length(x.n) - 1, 1 + {_byte('x.h', after)} % 9, {_byte('x.h', after)} % 10) as string)"
    return f"array_join(transform(split(x.m, ''), (c, i) -> if(c between '0' and '9' and {after} < length(x.n) and i >= length(regexp_extract(x.m, '{_COUNTRY}', 0)), {digit}, c)), '')"


def _surrogate(key: str) -> str:
    """SQL of the surrogate of x: struct(m, t, n, g: gender, k: attempt, h: hash)."""
    ip = f"array_join(transform(split(x.m, '[.]'), (o, i) -> cast(case length(o) when 1 then {_byte('x.h', 'i')} % 10 when 2 then 10 + {_byte('x.h', 'i')} % 90 else 100 + {_byte('x.h', 'i')} % 156 end as string)), '.')"
    by = {"email": _email(key), "ip": ip, "phone": _phone(), "card": _card(), "iban": _iban(), "ssn": _masked("x.m", "x.h")}
    return "case x.t " + " ".join(f"when '{t}' then {e}" for t, e in by.items()) + f" else {_person()} end"


def _hashed(key: str, t: str, n: str, k: str) -> str:
    h = lambda i: f"sha2(concat_ws('|', {_sql(key)}, {t}, {n}, cast({k} as string), '{i}'), 256)"
    return f"concat({h(0)}, {h(1)})"


def _default(n: str, h: str) -> str:
    """Gender of an entity without a title: of its first name, else drawn."""
    return f"if({_named(n)} <> '', {_named(n)}, if({_byte(h, '40')} % 2 = 0, 'f', 'm'))"


def _entities(mentions: str, key: str, known: str | None) -> str:
    """SQL array of struct(m, t, n, g, k, h) of the resolved mentions; ``known``: map of entity -> struct(k, g) of the exceptions."""
    k = f"coalesce({known}[concat_ws('|', e.t, e.n)].k, 0)" if known else "0"
    g = f"{known}[concat_ws('|', e.t, e.n)].g" if known else "cast(null as string)"
    c = f"transform({mentions}, e -> struct(e.m as m, e.t as t, e.n as n, {g} as g, {k} as k))"
    d = f"transform({c}, e -> struct(e.m as m, e.t as t, e.n as n, e.g as g, e.k as k, {_hashed(key, 'e.t', 'e.n', 'e.k')} as h))"
    return f"transform({d}, e -> struct(e.m as m, e.t as t, e.n as n, if(e.t = 'person', coalesce(e.g, {_default('e.n', _hashed(key, 'e.t', 'e.n', '0'))}), '') as g, e.k as k, e.h as h))"


def found(text: str = "text") -> str:
    return f"regexp_extract_all({text}, {_sql(PATTERN)}, 0)"


def assignments(docs: DataFrame, key: str) -> DataFrame:
    """t, n, m, uses, g, k, s: every entity of the corpus, a mention, its gender, attempt and surrogate; no two share one, none is an entity itself."""
    own = docs.filter(F.col("text").rlike(PATTERN)).select("text")
    each = _mentions(own).select(F.explode(F.expr(_resolved())).alias("x")).select("x.*")
    # the fullest mention stands for the entity
    best = F.max(F.struct(F.size(F.split(F.expr(_bare("m")), " ")), "m")).alias("b")
    counts = each.groupBy("t", "n").agg(best, F.count("*").alias("uses"), F.count_if(F.col("g") == "f").alias("f"), F.count_if(F.col("g") == "m").alias("m_"))
    told = F.expr(f"case when t <> 'person' then '' when f > m_ then 'f' when m_ > f then 'm' else {_default('n', _hashed(key, 't', 'n', '0'))} end")
    current = materialise(counts.select("t", "n", F.col("b.m").alias("m"), "uses", told.alias("g"), F.lit(0).alias("k")), "entities")
    real = current.select("t", F.col("n").alias("made"), F.lit(True).alias("is_real"))
    while True:  # an entity's next attempt is a new draw, a person's also a longer name
        shaped = current.withColumn("x", F.expr(f"struct(m, t, n, g, k, {_hashed(key, 't', 'n', 'k')} as h)")).withColumn("s", F.expr(_surrogate(key)))
        shaped = materialise(shaped.drop("x").withColumn("made", F.expr(_normal("s", "t"))), "shaped")
        first = shaped.groupBy("t", "made").agg(F.min("n").alias("owner"), F.count("*").alias("same"))
        clash = first.join(real, ["t", "made"], "left").filter("same > 1 or is_real").select("t", "made", F.when(F.col("is_real"), F.lit(None)).otherwise(F.col("owner")).alias("owner"))
        bad = shaped.join(clash, ["t", "made"]).filter(F.col("owner").isNull() | (F.col("owner") != F.col("n"))).filter(F.col("k") < MOST_TRIES).select("t", "n", F.lit(1).alias("again"))
        bad = materialise(bad, "again")
        if bad.isEmpty():
            return shaped.drop("made")
        current = shaped.select("t", "n", "m", "uses", "g", "k").join(bad, ["t", "n"], "left").withColumn("k", F.col("k") + F.coalesce("again", F.lit(0))).drop("again")


def replace_entities(docs: DataFrame, key: str, text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """(``docs`` with text replaced and ``n_entities``, the table of :func:`assignments`).  ``key`` is the caller's secret."""
    docs = docs.drop("n_entities")
    if text_col != "text":
        docs = docs.withColumnRenamed("text", "__other").withColumnRenamed(text_col, "text") if "text" in docs.columns else docs.withColumnRenamed(text_col, "text")
    table = assignments(docs, key)
    odd = table.filter((F.col("k") > 0) | ((F.col("t") == "person") & (F.col("g") != F.expr(_default("n", _hashed(key, "t", "n", "0"))))))
    exceptions = materialise(odd.select(F.concat_ws("|", "t", "n").alias("e"), "k", "g"), "exceptions")
    columns = docs.columns
    known = None
    if not exceptions.isEmpty():
        # looked up by what a text holds, so rows need no key of their own
        held = _mentions(docs.filter(F.col("text").rlike(PATTERN)).select("text")).select(F.xxhash64("text").alias("__h"), F.explode(F.array_distinct(F.transform(F.expr(_resolved()), lambda x: F.concat_ws("|", x.t, x.n)))).alias("e"))
        own = held.join(exceptions, "e").groupBy("__h").agg(F.map_from_entries(F.collect_set(F.struct("e", F.struct("k", "g")))).alias("__known"))
        own = materialise(own, "exceptions_by_text")
        docs = docs.withColumn("__t", F.xxhash64("text")).join(small(own, 100_000), F.col("__t") == F.col("__h"), "left").drop("__h", "__t")
        known = "__known"
    # the parts are columns of their own, so that each is computed once a text
    steps = _mentions(docs).withColumn("__x", F.expr(_entities(_resolved(), key, known)))
    made = f"transform(__x, x -> {_surrogate(key)})"
    rebuilt = F.expr(f"array_join(zip_with(split(text, __p, -1), {made}, (a, b) -> concat(coalesce(a, ''), coalesce(b, ''))), '')")
    has = F.size("__m") > 0
    out = steps.withColumns({"__new": F.when(has, rebuilt).otherwise(F.col("text")), "n_entities": F.when(has, F.size("__m")).otherwise(F.lit(0)).cast("long")})
    shown = {"text": text_col, "__other": "text"} if text_col != "text" else {}
    return out.select(*[(F.col("__new") if c == "text" else F.col(c)).alias(shown.get(c, c)) for c in columns], "n_entities"), table


def without_personal_data(docs: DataFrame, key: str) -> DataFrame:
    """``docs`` with entities replaced by surrogates; the same columns (n_chars, where there is one, is recounted)."""
    given = F.col("n_entities") if "n_entities" in docs.columns else None
    held = docs.withColumn("__n_entities", given).drop("n_entities") if given is not None else docs
    out, _ = replace_entities(held, key)
    out = out.drop("n_entities").withColumnRenamed("__n_entities", "n_entities").select(*docs.columns)
    if "n_chars" in docs.columns:
        kind = dict(docs.dtypes)["n_chars"]
        out = out.withColumn("n_chars", F.when(F.col("text").isNull(), F.col("n_chars")).otherwise(F.length("text").cast(kind)))
    return out
