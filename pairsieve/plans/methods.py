"""Queries of cut-offs, sampling, criteria, ranking, selection and measures."""

from __future__ import annotations

from pyspark.sql import functions as F

from pairsieve.operators import cutoffs as C
from pairsieve.operators.bleu import bleu
from pairsieve.operators.select import select_by_word_budget, select_top
from pairsieve.operators.storage import written
from pairsieve.plans import duck as D
from pairsieve.plans.basic import features, query
from pairsieve.spec import BELOW, PRESETS

NATIVE = ["char_en", "char_fg", "term_punct", "corpus_ok"]


def _mask(preset: str) -> str:
    bits = [f"case when coalesce({f} {'<' if f in BELOW else '>'} {float(c)}, false) then 0 else {1 << i} end" for i, (f, c) in enumerate(PRESETS[preset].cutoffs.items()) if c is not None and f in NATIVE]
    return " + ".join(bits)


def labelled(pair: str, preset: str) -> str:
    return f"{D.pairs_of(pair)}, lab as (select *, case when failed_mask = 0 then 1 else 0 end as label from (select *, {_mask(preset)} as failed_mask from feat))"


def _label(s, d, pair: str, preset: str):
    return C.apply_cutoffs(features(s, d, pair), PRESETS[preset])


for _p in "AB":
    for _c in ("seed", "crawl", "bic"):
        _n = f"{_c}_{_p}"
        query(f"apply_cutoffs_{_n}", f"{labelled(_p, _n)} select corpus, kind, failed_mask, label, count(*) as pairs from lab group by all")(
            lambda s, d, p=_p, n=_n: _label(s, d, p, n).groupBy("corpus", "kind", "failed_mask", "label").agg(F.count("*").alias("pairs"))
        )
        query(f"retention_{_n}", f"{labelled(_p, _n)} select corpus, count(*) as pairs, sum(label)::bigint as kept, round(avg(label), 6) as share from lab group by corpus")(lambda s, d, p=_p, n=_n: C.retention(_label(s, d, p, n), "corpus"))
    query(f"auc_fixed_{_p}", f"{D.pairs_of(_p)}, pts as (select score, sum(is_parallel) as pos, sum(1 - is_parallel) as neg from feat where corpus = 'crawl' group by score), w as (select *, sum(neg) over (order by score) - neg as below from pts) select round(sum(pos * (below + neg / 2.0)) / (sum(pos) * sum(neg)), 6)::double as auc from w")(
        lambda s, d, p=_p: C.auc(features(s, d, p).filter("corpus = 'crawl'"), "score", "is_parallel")
    )
    query(f"accuracy_fixed_{_p}", f"{labelled(_p, 'crawl_' + _p)} select count(*) as n, round(avg(case when (score >= 0.5) = (label = 1) then 1 else 0 end), 6) as accuracy from lab where corpus = 'crawl' and not ((((pair_id % 2147483647) * 2654435761 + 7) % 4294967296) // 65536 % 100 < 70)")(
        lambda s, d, p=_p: C.accuracy(_label(s, d, p, f"crawl_{p}").filter("corpus = 'crawl'").filter(~C.in_train()), "score")
    )
    query(f"info_criteria_fixed_{_p}", f"{labelled(_p, 'crawl_' + _p)}, t as (select count(*) as n, sum(pow(label - score, 2)) as rss from lab where corpus = 'crawl') select n, round(rss, 4) as rss, round(20 - 2 * ln(rss), 4) as aic, round(n * ln(rss / n) + 10 * ln(n), 2) as bic from t")(
        lambda s, d, p=_p: C.information_criteria(_label(s, d, p, f"crawl_{p}").filter("corpus = 'crawl'"), "score")
    )
    for _m in (1, 5, 10):
        _b = f"(select floor(sum(src_words) * {_m} / 40.6)::bigint as b from feat where corpus = 'crawl')"
        query(f"select_word_budget_{_m}_{_p}", f"{D.pairs_of(_p)}, o as (select *, coalesce(sum(src_words) over (order by score desc, pair_id rows between unbounded preceding and 1 preceding), 0) as before from feat where corpus = 'crawl') select pair_id, score, src_words from o where before < (select b from {_b})")(
            lambda s, d, p=_p, m=_m: _budget(s, d, p, m).select("pair_id", "score", "src_words")
        )
        query(f"precision_at_budget_{_m}_{_p}", f"{D.pairs_of(_p)}, o as (select *, coalesce(sum(src_words) over (order by score desc, pair_id rows between unbounded preceding and 1 preceding), 0) as before from feat where corpus = 'crawl') select count(*) as pairs, round(avg(is_parallel), 6) as precision_ from o where before < (select b from {_b})")(
            lambda s, d, p=_p, m=_m: _budget(s, d, p, m).agg(F.count("*").alias("pairs"), F.round(F.avg("is_parallel"), 6).alias("precision_"))
        )


def _budget(s, d, pair: str, millions: int):
    # texts are cut and scored once; all that follows reads these few numbers of a pair
    rows = written(features(s, d, pair).filter("corpus = 'crawl'").select("pair_id", "score", "src_words", "is_parallel"), "scored")
    total = rows.agg(F.sum("src_words")).first()[0] or 0
    return select_by_word_budget(rows, int(total * millions / 40.6), "score")


_quota = f"""{labelled("A", "crawl_A")}, z as (select failed_mask, count(*) as size from lab where corpus = 'crawl' and label = 0 group by 1), e as (select *, 2000::double * size / sum(size) over () as exact from z), b as (select *, floor(exact) as base from e),
r as (select *, 2000 - sum(base) over () as extra, row_number() over (order by round(exact - base, 9) desc, failed_mask) as rk from b), q as (select failed_mask, size, least(size, base + case when rk <= extra then 1 else 0 end)::bigint as quota from r)"""
query("stratified_quota", _quota + " select * from q")(lambda s, d: C.stratified_quota(_label(s, d, "A", "crawl_A").filter("corpus = 'crawl'"), 2000))
query("stratified_negatives", _quota + ", k as (select pair_id, failed_mask, row_number() over (partition by failed_mask order by ((pair_id % 2147483647) * 2654435761 + 1) % 4294967296, pair_id) as rk from lab where corpus = 'crawl' and label = 0) select pair_id, failed_mask from k join q using (failed_mask) where rk <= quota")(
    lambda s, d: C.stratified_negatives(_label(s, d, "A", "crawl_A").filter("corpus = 'crawl'"), 2000).select("pair_id", "failed_mask")
)
query("hash_split_counts", f"{D.pairs_of('A')} select kind, count(*) filter (where (((pair_id % 2147483647) * 2654435761 + 7) % 4294967296) // 65536 % 100 < 70) as train, count(*) as pairs from feat group by kind")(
    lambda s, d: features(s, d).groupBy("kind").agg(F.count_if(C.in_train()).alias("train"), F.count("*").alias("pairs"))
)
query("feature_histogram", f"{D.pairs_of('A')} select least(greatest(floor((term_punct + 8) / 8 * 64), 0), 63)::int as bin, count(*) as n from feat where corpus = 'crawl' group by 1")(lambda s, d: C.histogram(features(s, d).filter("corpus = 'crawl'"), "term_punct", -8.0, 0.0, 64))
query("score_granularity", f"{D.pairs_of('A')} select count(*) as n, count(distinct score) as distinct_scores from feat")(lambda s, d: C.granularity(features(s, d), "score"))
query("topk_pairs", f"{D.pairs_of('A')} select pair_id, score from feat order by score desc, pair_id limit 100")(lambda s, d: select_top(features(s, d), 100, "score").select("pair_id", "score"))

_grams = " union all ".join(f"select pair_id, {n} as n, list_transform(generate_series(1, len(T) - {n - 1}), lambda i: array_to_string(T[i:i + {n - 1}], ' ')) as gs from t where len(T) >= {n}" for n in range(1, 5))


def _gram_table(col: str) -> str:
    return f"(select pair_id, n, g, count(*) as c from (select pair_id, n, unnest(gs) as g from ({_grams.replace('T', col)})) group by all)"


query(
    "bleu_corpus",
    f"{D.pairs_of('A')}, t as (select pair_id, list_filter(string_split(tgt, ' '), lambda w: w <> '') as hh, list_filter(string_split(tgt_true, ' '), lambda w: w <> '') as rr from feat where corpus = 'crawl' and kind in (0, 6, 7, 8)), "
    f"m as (select h.n, sum(least(h.c, coalesce(r.c, 0))) as m, sum(h.c) as t from {_gram_table('hh')} h left join {_gram_table('rr')} r using (pair_id, n, g) group by h.n), z as (select sum(len(hh)) as hl, sum(len(rr)) as rl from t) "
    "select round(100 * exp(least(0.0, 1 - rl::double / hl) + (select avg(ln(m::double / t)) from m)), 4) as bleu, " + ", ".join(f"(select round(m::double / t, 6) from m where n = {n}) as p{n}" for n in range(1, 5)) + ", hl::bigint as hl, rl::bigint as rl from z",
)(lambda s, d: bleu(features(s, d).filter("corpus = 'crawl' and kind in (0, 6, 7, 8)"), "tgt", "tgt_true"))


def _presets_of(pair: str):
    """(preset, feature, cut-off or None, corpus that the preset is meant for) of a pair."""
    return [(p.name, f, None if c is None else float(c), "seed" if p.name.startswith("seed") else "crawl") for p in PRESETS.values() if p.name.split("_")[1] == pair for f, c in p.cutoffs.items()]


def _preset_sql(pair: str) -> str:
    passes = lambda f, c: f"count(*) filter (where {f} {'<' if f in BELOW else '>'} {c})" if c is not None and f in NATIVE else "null::bigint"
    rows = " union all ".join(f"select '{name}' as preset, '{f}' as feature, {'null' if c is None else c}::double as cutoff, count(*) as pairs, {passes(f, c)} as passed from feat where corpus = '{corpus}'" for name, f, c, corpus in _presets_of(pair))
    return f"{D.pairs_of(pair)} {rows}"


@query("presets", " union all ".join(f"select * from ({_preset_sql(p)})" for p in "AB"))
def _presets(s, d):
    """preset, feature, cutoff, pairs of the preset's corpus, and how many pass (null: no cut-off, or a model's feature)."""
    out = None
    for pair in "AB":
        of = lambda corpus: F.col("corpus") == corpus
        passes = lambda f, c, corpus: F.count_if(of(corpus) & (F.col(f) < c if f in BELOW else F.col(f) > c)) if c is not None and f in NATIVE else F.lit(None).cast("long")
        rows = F.array(*[F.struct(F.lit(name).alias("preset"), F.lit(f).alias("feature"), F.lit(c).cast("double").alias("cutoff"), F.count_if(of(corpus)).alias("pairs"), passes(f, c, corpus).alias("passed")) for name, f, c, corpus in _presets_of(pair)])
        each = features(s, d, pair).agg(rows.alias("x")).select(F.inline("x"))
        out = each if out is None else out.unionByName(each)
    return out
