"""DuckDB twins: common table expressions that rebuild the derived pairs and native features."""

from __future__ import annotations

from pairsieve.functions.native import WEIGHTS
from pairsieve.spec import LATIN, PAIRS

TERMINAL = r"\.\.\.|[.?!]"
MARKUP = r"</?[A-Za-z][^>]*>"


def _render(expr: str, pair: str) -> str:
    s = PAIRS[pair]
    return f"translate(lower({expr}), '{LATIN}{'0123456789' if s.native_digits else ''}', '{s.letters}{s.native_digits}')"


def sentences() -> str:
    return "sent as materialized (select doc_id, lang, cast(i - 1 as int) as sent_no, ls[i] as line from (select doc_id, lang, ls, unnest(generate_series(1, len(ls))) as i from (select doc_id, lang, string_split(replace(text, '. ', '.' || chr(10)), chr(10)) as ls from documents)))"


def bitext(pair: str, name: str = "bitext") -> str:
    p = f"_{name}"
    return f"""
e0{p} as materialized (select *, case when doc_id % 5 = 0 then 'seed' else 'crawl' end as corpus, (doc_id * 7 + sent_no * 3) % 10 as k0 from sent where lang = 'en'),
e1{p} as materialized (select *, cast(case when corpus = 'crawl' then k0 when k0 = 8 then 8 when k0 = 9 then 3 else 0 end as int) as kind from e0{p}),
e2{p} as materialized (select *, case when sent_no % 2 = 0 or kind = 6 then 'No ' || (doc_id + 11) || ' ' || line else line end as src from e1{p}),
e3{p} as materialized (select *, {_render("src", pair)} as tgt_true from e2{p}),
f{p} as materialized (select doc_id, coalesce(lead(tgt_true) over (order by doc_id), first_value(tgt_true) over (order by doc_id)) as next_head from e3{p} where sent_no = 0),
o{p} as materialized (select line as other, row_number() over (order by doc_id) - 1 as rk, count(*) over () as n_other from sent where lang <> 'en' and sent_no = 0),
e4{p} as materialized (select e.*, f.next_head, o.other, lead(e.tgt_true) over (partition by e.doc_id order by e.sent_no) as next_line from e3{p} e join f{p} f using (doc_id) left join o{p} o on o.rk = e.doc_id % (select max(n_other) from o{p})),
{name} as materialized (select doc_id * 100000 + sent_no as pair_id, corpus, '{pair}' as lang_pair, kind, src, tgt, tgt_true, cast(tgt = tgt_true as int) as is_parallel from (select *, case kind
  when 2 then coalesce(next_line, next_head) when 3 then next_head when 4 then src when 5 then other when 6 then {_render("'No ' || (doc_id * 3 + 12) || ' ' || line", pair)}
  when 7 then '<p>' || tgt_true || '</p>' when 8 then array_to_string(list_slice(string_split(tgt_true, ' '), 1, greatest(1, len(string_split(tgt_true, ' ')) // 4)), ' ')
  when 9 then replace(tgt_true, ' ', '! ') else tgt_true end as tgt from e4{p}))"""


def n_tokens(c: str) -> str:
    return f"len(list_filter(string_split({c}, ' '), lambda w: w <> ''))"


def char_score(c: str, ranges: str) -> str:
    seen = f"regexp_replace({c}, '[\\s\\p{{P}}]', '', 'g')"
    return f"case when length({seen}) = 0 then 0.0::double else length(regexp_replace({seen}, '[^{ranges}]', '', 'g'))::double / length({seen}) end"


def marks(c: str) -> str:
    return f"len(regexp_extract_all({c}, '{TERMINAL}'))"


def term_punct(a: str, b: str) -> str:
    x, y = marks(a), marks(b)
    return f"(0.0 - ln(abs({x} - {y}) + greatest({x} - 1, 0) + greatest({y} - 1, 0) + 1.0))"


def digits(c: str, pair: str) -> str:
    s = PAIRS[pair]
    plain = f"translate({c}, '{s.native_digits}', '0123456789')" if s.native_digits else c
    return f"regexp_replace({plain}, '[^1-9]', '', 'g')"


def corpus_ok(a: str, b: str) -> str:
    x, y = n_tokens(a), n_tokens(b)
    return f"cast({x} between 1 and 100 and {y} between 1 and 100 and greatest({x}, {y}) <= 9 * least({x}, {y}) and not regexp_matches({a}, '{MARKUP}') and not regexp_matches({b}, '{MARKUP}') as int)"


def features(pair: str, name: str = "feat", source: str = "bitext") -> str:
    s = PAIRS[pair]
    return f"""{name} as materialized (select *, {char_score("src", s.english)} as char_en, {char_score("tgt", s.foreign)} as char_fg, {term_punct("src", "tgt")} as term_punct,
  {digits("src", pair)} as digits_src, {digits("tgt", pair)} as digits_tgt, {corpus_ok("src", "tgt")} as corpus_ok,
  case when greatest(length(src), length(tgt)) = 0 then 0.0::double else least(length(src), length(tgt))::double / greatest(length(src), length(tgt)) end as len_ratio,
  {n_tokens("src")} as src_words from {source})"""


def score() -> str:
    z = " + ".join(f"{k} * {float(w)}::double" for k, w in WEIGHTS.items() if k != "bias")
    return f"1 / (1 + exp(-({WEIGHTS['bias']}::double + {z})))"


def seed_rules(pair: str) -> dict[str, str]:
    s = PAIRS[pair]
    a, b = n_tokens("src"), n_tokens("tgt")
    return {
        "len_ratio_ok": f"greatest({a}, {b}) <= 3 * least({a}, {b})",
        "max_words_ok": f"{a} <= 100 and {b} <= 100",
        "max_word_len_ok": "not regexp_matches(src, '\\S{40,}') and not regexp_matches(tgt, '\\S{40,}')",
        "no_markup": f"not regexp_matches(src, '{MARKUP}') and not regexp_matches(tgt, '{MARKUP}')",
        "foreign_only": f"regexp_replace(tgt, '[{s.foreign}\\s\\p{{P}}]', '', 'g') = ''",
        "no_foreign_in_en": f"not regexp_matches(src, '[{s.foreign}]')",
    }


def pairs_of(pair: str) -> str:
    """``with`` clause: sent, bitext, feat (with the fixed score as ``score``)."""
    return f"with {sentences()}, {bitext(pair)}, {features(pair, 'feat0')}, feat as materialized (select *, round({score()}, 6) as score from feat0)"
