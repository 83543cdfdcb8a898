"""DuckDB twins of the corpus queries that SQL can express on whole tables."""

from __future__ import annotations

from pairsieve.llm import secretscan
from pairsieve.llm.quality import OCTAVE, RATIOS

WORD = r"[^\x20\x09-\x0D]+"


def _op10() -> str:
    ratio = " union all ".join(f"select r, g_lang, g_source, n_words < 10 or 100 * n_repeat_words > 20 * n_words as failed, '{r}' as ratio, case when {d} > 0 then 1000 * {n} // {d} else 0 end as v from s" for r, (n, d) in RATIOS.items())
    rank = lambda q, c: f"min(case when 100 * upto >= {q} * total then {c} end)"
    low = lambda b: f"case when {b} < 16 then {b} else (8 + ({b} - 16) % 8) << (({b} - 16) // 8 + 1)::int end"
    levels = ["g_lang, g_source", "g_lang, ''", "'', ''"]
    sketch = " union all ".join(f"select {i} as level, {k}, ratio, bin, count(*) as n from b group by all" for i, k in enumerate(levels))
    return rf"""
with d as (select row_number() over () as r, doc_id, lang, source, coalesce(text, '') as text from documents),
w as (select r, unnest(ws) as word, unnest(generate_series(1, len(ws))) as i, len(ws) as n from (select r, regexp_extract_all(text, '{WORD}') as ws from d)),
g as (select r, i, case when i + 4 <= n then concat_ws(' ', word, lead(word, 1) over o, lead(word, 2) over o, lead(word, 3) over o, lead(word, 4) over o) end as gram from w window o as (partition by r order by i)),
t as (select r, i, case when gram is not null and count(*) over (partition by r, gram) > 1 then 1 else 0 end as twice from g),
c as (select r, i, max(twice) over (partition by r order by i rows between 4 preceding and current row) as covered from t),
p as (select r, sum(covered)::bigint as n_repeat_words from c group by r),
l as (select r, count(*)::bigint as n_lines, (count(*) - count(distinct line))::bigint as n_dup_lines from (select r, unnest(string_split(text, chr(10))) as line from d) where regexp_matches(line, '{WORD}') group by r),
s as (select d.r, d.doc_id, coalesce(d.lang, chr(0)) as g_lang, coalesce(d.source, chr(0)) as g_source, len(regexp_extract_all(text, '{WORD}'))::bigint as n_words,
  length(regexp_replace(text, '[\x20\x09-\x0D]', '', 'g'))::bigint as word_chars,
  length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::bigint as n_symbols,
  length(regexp_replace(text, '[^!?]', '', 'g'))::bigint as n_marks,
  length(regexp_replace(text, '[^A-ZÀ-ÖØ-Þ]', '', 'g'))::bigint as n_upper,
  coalesce(l.n_dup_lines, 0) as n_dup_lines, coalesce(l.n_lines, 0) as n_lines, coalesce(p.n_repeat_words, 0) as n_repeat_words
  from d left join p using (r) left join l using (r)),
v as ({ratio}),
b as (select *, case when v < 16 then v else 16 + 8 * (length(bin(v)) - 5) + (v >> (length(bin(v)) - 4)) - 8 end as bin from v where not failed),
k(level, kl, ks, ratio, bin, n) as ({sketch}),
cum as (select *, sum(n) over (partition by level, kl, ks, ratio order by bin) as upto, sum(n) over (partition by level, kl, ks, ratio) as total, {low("bin")} as low from k),
q as (select level, kl, ks, ratio, max(total) as total, {rank(25, "low")} as q25, {rank(75, "low")} as q75, {rank(75, "bin")} as b75 from cum group by all),
held as (select level, kl, ks, ratio, bin as held, lead(bin) over (partition by level, kl, ks, ratio order by bin) - bin as width from cum join q using (level, kl, ks, ratio, total) where bin = b75 or bin > b75 and 1000 * n >= total),
valley as (select level, kl, ks, ratio, arg_max(held, width * 1000 + held) as held from held where width >= {OCTAVE} group by all),
fence as (select q.level, q.kl, q.ks, q.ratio, total, case when held is not null then greatest(q75 + 3 * (q75 - q25), {low("(held + 1)")} - 1) end as fence from q left join valley using (level, kl, ks, ratio)),
f as (select a.kl as g_lang, a.ks as g_source, a.ratio, case when a.total >= 20 then a.fence when l.total >= 20 then l.fence else e.fence end as fence
  from fence a join fence l on l.level = 1 and l.kl = a.kl and l.ratio = a.ratio join fence e on e.level = 2 and e.ratio = a.ratio where a.level = 0),
x as (select r, bool_or(coalesce(v > fence, false)) as over_ from v left join f using (g_lang, g_source, ratio) group by r)
select s.doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
  n_words < 10 or 100 * n_repeat_words > 20 * n_words as base_failed,
  not (n_words < 10 or 100 * n_repeat_words > 20 * n_words) and not over_ as kept
from s join x using (r)"""


def _op3() -> str:
    q = lambda s: "'" + s.replace("'", "''") + "'"
    kinds = list(secretscan.KINDS)
    parts = []
    for k, (pattern, group, least, _) in secretscan.KINDS.items():
        parts.append(
            f"select r, doc_id, source, {kinds.index(k)} as kind, i, length(ms[i]) as len, vs[i] as value, "
            f"coalesce(list_sum(list_transform(ps[1:i], lambda x: length(x))), 0) + coalesce(list_sum(list_transform(ms[1:i - 1], lambda x: length(x))), 0) as start_ "
            f"from (select *, unnest(generate_series(1, len(ms))) as i from (select r, doc_id, source, regexp_extract_all(text, {q(pattern)}, 0) as ms, regexp_extract_all(text, {q(pattern)}, {group}) as vs, regexp_split_to_array(text, {q(pattern)}) as ps from d)) where length(vs[i]) >= {least}"
        )
    name = "case kind " + " ".join(f"when {i} then '{k}'" for i, k in enumerate(kinds)) + " end"
    joined = lambda where: f"coalesce(string_agg({name} || ':' || start_::bigint || ':' || (start_ + len)::bigint, ',' order by start_, kind){where}, '')"
    return f"""
with d as (select row_number() over () as r, doc_id, source, coalesce(text, '') as text from documents),
s as ({" union all ".join(parts)}),
o as (select value, count(distinct coalesce(source, chr(0))) as owners from s group by value),
v as (select value, owners, case when owners >= 3 then 'copied' when owners = 1 and regexp_matches(value, '[0-9]') and regexp_matches(value, '[A-Za-z]') and length(value) >= 16
   and len(list_distinct(string_split(value, ''))) >= 8 and not regexp_matches(value, '{secretscan.PLACEHOLDER}') then 'live' else 'other' end as verdict from o),
g as (select r, count(*) filter (where kind = 0) as n_assign, count(*) filter (where kind = 1) as n_access, count(*) filter (where kind = 2) as n_hex,
   {joined(" filter (where kind < 3)")} as base, {joined("")} as spans, count(*) filter (where verdict = 'live') as n_live, count(*) filter (where verdict = 'copied') as n_copied from s join v using (value) group by r)
select doc_id, coalesce(n_assign, 0) as n_assign, coalesce(n_access, 0) as n_access, coalesce(n_hex, 0) as n_hex, sha256(coalesce(base, '')) as base_sha256, coalesce(spans, '') as spans,
  coalesce(n_live, 0) as n_live, coalesce(n_copied, 0) as n_copied from d left join g using (r)"""


def _op7() -> str:
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    return rf"""
with recursive d as (select row_number() over () as r, doc_id, regexp_extract_all(translate(coalesce(text, ''), '{upper}', '{lower}'), '{WORD}') as ws from documents),
g as (select distinct r, case when len(ws) < 5 then array_to_string(ws, ' ') else array_to_string(ws[i:i + 4], ' ') end as gram from (select r, ws, unnest(generate_series(1, greatest(1, len(ws) - 4))) as i from d where len(ws) > 0)),
n as (select r, count(*) as n from g group by r),
pair as (select a.r as a, b.r as b, count(*) as c from g a join g b on a.gram = b.gram and a.r < b.r group by all),
link as (select a, b from pair join n x on x.r = a join n y on y.r = b where 100 * c >= 80 * (x.n + y.n - c)),
edge as (select a, b from link union all select b, a from link),
reach(a, b) as (select a, b from edge union select reach.a, edge.b from reach join edge on reach.b = edge.a),
least as (select a, min(doc_id) as least from reach join d on d.r = b group by a)
select d.doc_id, coalesce(n.n, 0) as n_shingles, least(d.doc_id, coalesce(least.least, d.doc_id)) as component_id from d left join n using (r) left join least on least.a = d.r"""


def oracle_sql() -> dict[str, str]:
    return {"op3_secret_ownership": _op3(), "op7_jaccard_regions": _op7(), "op10_adaptive_thresholds": _op10()}
