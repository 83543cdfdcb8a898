"""Queries of the learned features."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.operators import lexical as L
from pairsieve.operators import ngram as G
from pairsieve.plans import duck as D
from pairsieve.plans.basic import features, query
from pairsieve.operators.storage import dropped, written
from pairsieve.sources.bitext import bitext, table
from pairsieve.functions.native import clean_seed
from pairsieve.spec import PAIRS


def clean(s, d, pair="A"):
    return clean_seed(features(s, d, pair).filter("corpus = 'seed'"), PAIRS[pair])


def _align_costs(s, d):
    pairs = written(bitext(s, d, "A").select("pair_id", "corpus", "src", "tgt"), "pairs")
    crawl = written(pairs.filter("corpus = 'crawl'").select("pair_id", "src", "tgt"), "crawl")
    seed = written(clean_seed(pairs.filter("corpus = 'seed'"), PAIRS["A"]).select("pair_id", "src", "tgt"), "seed")
    dropped(pairs)
    return L.align_costs(seed, [crawl])[0]


_cleaned = f"{D.pairs_of('A')}, seed as materialized (select * from feat where corpus = 'seed' and {' and '.join(D.seed_rules('A').values())})"
_tok = lambda c: f"list_transform(list_filter(string_split(lower({c}), ' '), lambda w: w <> ''), lambda w: w[1:10])"
_ibm = f"""{_cleaned}, t0 as materialized (select pair_id, {_tok('src')} as es, {_tok('tgt')} as fs from seed), j as materialized (select pair_id, es, unnest(generate_series(1, len(fs))) as j, fs from t0),
x as materialized (select pair_id, j, fs[j] as f, unnest(es) as e from j),
c1 as materialized (select e, f, sum(w) as c from (select e, f, 1.0::double / count(*) over (partition by pair_id, j) as w from x) group by e, f), m1 as materialized (select e, f, c / sum(c) over (partition by e) as t from c1),
c2 as materialized (select e, f, sum(w) as c from (select e, f, t / sum(t) over (partition by pair_id, j) as w from x join m1 using (e, f)) group by e, f), m2 as materialized (select e, f, c / sum(c) over (partition by e) as t from c2)"""
query("ibm1_iter1", f"{_ibm} select e, f, round(t + 1e-9, 6) as t from m1")(lambda s, d: L.ibm1(clean(s, d), 1).select("e", "f", F.round(F.col("t") + 1e-9, 6).alias("t")))
query("ibm1_iter2", f"{_ibm} select e, f, round(t + 1e-9, 6) as t from m2")(lambda s, d: L.ibm1(clean(s, d), 2).select("e", "f", F.round(F.col("t") + 1e-9, 6).alias("t")))
query("ibm1_align_cost", f"{_ibm}, y0 as materialized (select pair_id, {_tok('src')} as es, {_tok('tgt')} as fs from feat where corpus = 'crawl'), y1 as materialized (select pair_id, es, unnest(generate_series(1, len(fs))) as j, fs from y0), y as materialized (select pair_id, j, fs[j] as f, unnest(es) as e from y1), b as materialized (select pair_id, j, max(coalesce(t, 1e-6)) as m from y left join m2 using (e, f) group by all) select pair_id, round(avg(-ln(greatest(m, 1e-6))), 5) as align_cost from b group by pair_id")(
    lambda s, d: _align_costs(s, d).select("pair_id", F.round("align_cost", 5).alias("align_cost"))
)
_marked = lambda c: f"list_concat(['<s>'], list_concat(list_filter(string_split(lower({c}), ' '), lambda w: w <> ''), ['</s>']))"
_kn = f"""{_cleaned}, t as materialized (select {_marked('src')} as t from seed), b as materialized (select t[i] as h, t[i + 1] as w from (select t, unnest(generate_series(1, len(t) - 1)) as i from t)),
c as materialized (select h, w, count(*) as c from b group by all), u as materialized (select w, count(*) as l from c group by w), z as materialized (select sum(l)::double as types, count(*) as v from u),
one as materialized (select w, (l - 0.75) / types + 0.75 * v / types / (v + 1) as q from u cross join z),
ctx as materialized (select h, 0.75::double * count(*) / sum(c) as gamma, sum(c) as ch from c group by h),
k as materialized (select h, w, (c - 0.75) / ch + gamma * q as p from c join ctx using (h) join one using (w))"""
query("ngram_counts_2", f"{_kn} select h, w, c from c")(lambda s, d: G.gram_counts(G.marked_words(clean(s, d), "pair_id", "src"), 2).select(F.col("ctx").alias("h"), "w", "c"))


def _bigrams(s, d):
    return G.fixed_order(G.marked_words(clean(s, d), "pair_id", "src"), 2, 0.75)


query("kn_bigram_model", f"{_kn} select h, w, round(p, 6)::double as p from k")(lambda s, d: _bigrams(s, d).grams.filter("n = 2").select(F.col("ctx").alias("h"), "w", F.round("p", 6).alias("p")))
query(
    "kn_bigram_entropy",
    f"""{_kn}, y as materialized (select pair_id, {_marked('src')} as t from feat where corpus = 'crawl'), v as materialized (select pair_id, t[i] as h, t[i + 1] as w from (select pair_id, t, unnest(generate_series(1, len(t) - 1)) as i from y)),
s as (select pair_id, coalesce(p, coalesce(gamma, 1.0) * coalesce(q, (select 0.75 * v / types / (v + 1) from z))) as p from v left join k using (h, w) left join ctx using (h) left join one using (w)) select pair_id, round(avg(-log10(p)), 5) as entropy from s group by pair_id""",
)(lambda s, d: G.entropy(G.marked_words(features(s, d).filter("corpus = 'crawl'"), "pair_id", "src"), "pair_id", _bigrams(s, d)).select("pair_id", F.round("entropy", 5).alias("entropy")))
_all_grams = " union all ".join(f"select {n} as n, array_to_string(t[i:i + {n - 1}], ' ') as g from (select t, unnest(generate_series({2 if n == 1 else 1}, len(t) - {n - 1})) as i from t)" for n in (1, 2, 3))
query("ngram_counts_1_3", f"{_kn}, a as ({_all_grams}) select n, g, count(*) as c from a group by all")(
    lambda s, d: reduce(DataFrame.unionByName, [G.gram_counts(G.marked_words(clean(s, d), "pair_id", "src"), n).select(F.lit(n).alias("n"), "g", "c") for n in (1, 2, 3)])
)
_words = "list_filter(regexp_extract_all(lower(src), '[\\p{L}\\p{M}\\p{N}]+|[^\\s\\p{L}\\p{M}\\p{N}]'), lambda w: w <> '')"
_symbols = "list_transform(generate_series(1, length(word)), lambda i: substr(word, i, 1) || case when i = length(word) then '▁' else '' end)"
query("bpe_first_pairs", f"{_cleaned}, w as (select word, count(*) as c from (select unnest({_words}) as word from seed) group by word), y as (select {_symbols} as s, c from w), p as (select s[i] as a, s[i + 1] as b, c from (select s, c, unnest(generate_series(1, len(s) - 1)) as i from y)) select a, b, sum(c)::bigint as c from p group by all")(
    lambda s, d: G.pair_counts(G.word_counts(clean(s, d), "src"))
)
_docs = "docs as (select doc_id, lang, string_split(' ' || lower(text) || ' ', '') as cs from documents)"
_g = "list_transform(generate_series(1, greatest(1, len(cs) - 2)), lambda i: cs[i] || cs[i + 1] || cs[i + 2])"
_SPLIT = "(((doc_id % 2147483647) * 2654435761 + 7) % 4294967296) {div} 65536 % 100 < 70"


def _lid_with(where: str) -> str:
    return f"""with {_docs}, c as materialized (select lang, g, count(*) as c from (select lang, unnest({_g}) as g from docs where {where}) group by all), v as materialized (select count(distinct g) as v from c), t as materialized (select lang, sum(c) as total from c group by lang),
m as materialized (select t.lang, gs.g, ln((coalesce(c.c, 0) + 0.5::double) / (total + 0.5::double * v)) as lp from (select distinct g from c) gs cross join t cross join v left join c on c.lang = t.lang and c.g = gs.g)"""
_lid = _lid_with("true")
query("lid_char_counts", f"{_lid} select lang, count(*) as grams, sum(c)::bigint as n from c group by lang")(lambda s, d: L.char_grams(table(s, d, "documents").select("lang", "text"), "text").groupBy("lang", "g").agg(F.count("*").alias("c")).groupBy("lang").agg(F.count("*").alias("grams"), F.sum("c").alias("n")))


def _detected(s, d, held_out: bool = False):
    """Detections of all documents by a detector that learnt from all, or of the 30 % that it did not learn from."""
    docs = table(s, d, "documents")
    train = F.expr(_SPLIT.format(div="div"))
    model = L.train_char_language(docs.filter(train) if held_out else docs, "text", "lang")
    seen = docs.filter(~train) if held_out else docs
    return seen.select("doc_id", "lang").join(L.detect_char_language(seen, "doc_id", "text", model), "doc_id")


def _pred_with(where: str, of: str = "true") -> str:
    return f"""{_lid_with(where)}, s as materialized (select doc_id, m.lang, sum(lp) as s, count(*) as n from (select doc_id, unnest({_g}) as g from docs where {of}) x join m using (g) group by all), r as materialized (select *, row_number() over (partition by doc_id order by round(s, 9) desc, lang) as rk, lead(s) over (partition by doc_id order by round(s, 9) desc, lang) as second from s),
p as materialized (select doc_id, lang as lang_pred, round(100 * (1 - exp(-(s - coalesce(second, s)) / n * 10.0)), 4) as reliability from r where rk = 1)"""
_pred = _pred_with("true")
_rest = _pred_with(_SPLIT.format(div="//"), f"not ({_SPLIT.format(div='//')})")
query("lid_gated", f"{_pred} select d.doc_id, lang_pred, round(case when lang_pred = d.lang then reliability else 0.0 end, 2) as lid1 from documents d join p using (doc_id)")(lambda s, d: _detected(s, d).select("doc_id", "lang_pred", F.round(L.gate(F.col("lang_pred"), F.col("reliability"), F.col("lang")), 2).alias("lid1")))
query("lid_confusion", f"{_rest} select d.lang, count(*) filter (where lang_pred = 'de') as de, count(*) filter (where lang_pred = 'en') as en, count(*) filter (where lang_pred = 'es') as es, count(*) filter (where lang_pred = 'fr') as fr from documents d join p using (doc_id) group by d.lang")(
    lambda s, d: _detected(s, d, True).groupBy("lang").agg(*[F.count_if(F.col("lang_pred") == x).alias(x) for x in ("de", "en", "es", "fr")])
)
