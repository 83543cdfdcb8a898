"""Queries of the derived pairs, clean-up rules, native features and cut-offs."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.functions import native as N
from pairsieve.plans import duck as D
from pairsieve.sources.bitext import bitext, numeral_pairs, page_paragraphs, sentences, table, turn_pairs
from pairsieve.spec import PAIRS

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return put


def r6(c) -> F.Column:
    return F.round(c, 6)


def features(spark: SparkSession, sf_dir: str, pair: str = "A") -> DataFrame:
    """Derived pairs with native features and the fixed score."""
    return N.native_features(bitext(spark, sf_dir, pair), PAIRS[pair]).withColumn("score", r6(N.linear_score()))


for _p in "AB":
    _spec = PAIRS[_p]
    _with = f"with {D.sentences()}, {D.bitext(_p)}"
    query(f"bitext_{_p}", f"{_with} select * from bitext")(lambda s, d, p=_p: bitext(s, d, p))
    _rules = D.seed_rules(_p)
    _flags = ", ".join(f"{v} as {k}" for k, v in _rules.items())
    query(f"seed_clean_flags_{_p}", f"{_with} select pair_id, {_flags} from bitext where corpus = 'seed'")(
        lambda s, d, p=_p: N.clean_seed(bitext(s, d, p).filter("corpus = 'seed'"), PAIRS[p], "flag").select("pair_id", *N.seed_rules(F.col("src"), F.col("tgt"), PAIRS[p]))
    )
    query(f"seed_{_p}_clean", f"{_with} select pair_id, src, tgt from bitext where corpus = 'seed' and {' and '.join(_rules.values())}")(
        lambda s, d, p=_p: N.clean_seed(bitext(s, d, p).filter("corpus = 'seed'"), PAIRS[p]).select("pair_id", "src", "tgt")
    )
    query(f"seed_drop_report_{_p}", f"{_with} select count(*) as pairs, count(*) filter (where {' and '.join(_rules.values())}) as kept, " + ", ".join(f"count(*) filter (where not ({v})) as fail_{k}" for k, v in _rules.items()) + " from bitext where corpus = 'seed'")(
        lambda s, d, p=_p: N.clean_seed(bitext(s, d, p).filter("corpus = 'seed'"), PAIRS[p], "flag").agg(
            F.count("*").alias("pairs"), F.count_if(F.col("drop_mask") == 0).alias("kept"), *[F.count_if(~F.col(k)).alias(f"fail_{k}") for k in N.seed_rules(F.col("src"), F.col("tgt"), PAIRS[p])]
        )
    )
    query(f"native_features_{_p}", f"{D.pairs_of(_p)} select pair_id, round(char_en, 6) as char_en, round(char_fg, 6) as char_fg, round(term_punct, 6) as term_punct, digits_src, digits_tgt, corpus_ok, round(len_ratio, 6) as len_ratio, src_words from feat")(
        lambda s, d, p=_p: features(s, d, p).select("pair_id", r6("char_en").alias("char_en"), r6("char_fg").alias("char_fg"), r6("term_punct").alias("term_punct"), "digits_src", "digits_tgt", "corpus_ok", r6("len_ratio").alias("len_ratio"), "src_words")
    )
    for _f in ("char_en", "char_fg", "term_punct", "corpus_ok", "len_ratio"):
        query(f"{_f}_{_p}", f"{D.pairs_of(_p)} select corpus, kind, count(*) as pairs, round(avg({_f}), 6) as mean, round(min({_f}), 6) as lo, round(max({_f}), 6) as hi from feat group by corpus, kind")(
            lambda s, d, p=_p, f=_f: features(s, d, p).groupBy("corpus", "kind").agg(F.count("*").alias("pairs"), r6(F.avg(f)).alias("mean"), r6(F.min(f)).alias("lo"), r6(F.max(f)).alias("hi"))
        )
    query(f"corpus_stats_{_p}", f"{D.pairs_of(_p)} select corpus, count(*) as pairs, sum(src_words)::bigint as en_words from feat group by corpus")(
        lambda s, d, p=_p: features(s, d, p).groupBy("corpus").agg(F.count("*").alias("pairs"), F.sum("src_words").alias("en_words"))
    )
    query(f"score_char_length_{_p}", f"{D.pairs_of(_p)} select pair_id, score as plain, round(score * char_en * char_fg * len_ratio + 1e-9, 5) as product, round(score * least(char_en, char_fg) * len_ratio + 1e-9, 5) as product_min from feat")(
        lambda s, d, p=_p: features(s, d, p).select("pair_id", F.col("score").alias("plain"), F.round(N.product_score(F.col("score")) + 1e-9, 5).alias("product"), F.round(N.product_score(F.col("score"), "min") + 1e-9, 5).alias("product_min"))
    )


@query("scan_documents_pruned", "select lang, count(*) as docs, sum(n_chars)::bigint as chars from documents where n_chars > 500 group by lang")
def _scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").filter("n_chars > 500").groupBy("lang").agg(F.count("*").alias("docs"), F.sum("n_chars").alias("chars"))


@query("bitext_positional", f"with {D.sentences()} select lang, count(*) as sentences, max(sent_no) as last_no from sent group by lang")
def _positional(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sentences(table(spark, sf_dir, "documents")).groupBy("lang").agg(F.count("*").alias("sentences"), F.max("sent_no").alias("last_no"))


@query("pages_paragraphs", f"select page_id, count(*) as paras, count(*) filter (where regexp_matches(p, '{D.MARKUP}')) as raw_flagged, count(*) filter (where regexp_matches(regexp_replace(p, '{D.MARKUP}', '', 'g'), '{D.MARKUP}')) as clean_flagged from (select page_id, unnest(regexp_extract_all(html, '<p>(.*?)</p>', 0)) as p from pages) group by page_id")
def _pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    clean = F.regexp_replace("para", N.MARKUP, "")
    return page_paragraphs(spark, sf_dir).groupBy("page_id").agg(F.count("*").alias("paras"), F.count_if(N.has_markup(F.col("para"))).alias("raw_flagged"), F.count_if(N.has_markup(clean)).alias("clean_flagged"))


@query("turn_pairs_lead", "select count(*) as pairs, sum(length(a))::bigint as src_chars, sum(length(b))::bigint as tgt_chars from (select text as a, lead(text) over (partition by conv_id order by turn, role, text) as b from conversations) where b is not null")
def _turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return turn_pairs(spark, sf_dir).agg(F.count("*").alias("pairs"), F.sum(F.length("src")).alias("src_chars"), F.sum(F.length("tgt")).alias("tgt_chars"))


_nums = """with n as (select l_orderkey, l_linenumber, l_partkey, l_suppkey, 'order ' || l_orderkey || ' quantity ' || l_quantity::int || ' shipped ' || strftime(l_shipdate, '%Y-%m-%d') as src,
  {render} as tgt from (select *, case when l_linenumber = 7 then l_quantity::int + 1 else l_quantity::int end as q2, year(l_shipdate)::varchar as y,
  case when l_linestatus = 'F' then regexp_replace(strftime(l_shipdate, '%m'), '^0', '') else strftime(l_shipdate, '%m') end as m, case when l_linestatus = 'F' then regexp_replace(strftime(l_shipdate, '%d'), '^0', '') else strftime(l_shipdate, '%d') end as d from lineitem))"""
_nums = _nums.replace("{render}", D._render("'order ' || l_orderkey || ' quantity ' || q2 || ' shipped ' || case when l_returnflag = 'R' then d || '-' || m || '-' || y else y || '-' || m || '-' || d end", "A"))


@query("numeral_pairs_render", _nums + " select l_orderkey, l_linenumber, l_partkey, l_suppkey, src, tgt from n")
def _render(spark: SparkSession, sf_dir: str) -> DataFrame:
    return numeral_pairs(spark, sf_dir)


def _digit_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return numeral_pairs(spark, sf_dir).withColumns({"x": N.digits(F.col("src")), "y": N.digits(F.col("tgt"), PAIRS["A"].native_digits)})


_xy = _nums + f", xy as (select *, {D.digits('src', 'B')} as x, {D.digits('tgt', 'A')} as y from n)"
_count = lambda c, d: f"(length({c}) - length(replace({c}, '{d}', '')))"
_multi = " + ".join(f"least({_count('x', d)}, {_count('y', d)})" for d in "123456789")


@query("numeral_bounds", _xy + f" select l_orderkey, l_linenumber, l_partkey, l_suppkey, x, y, round(case when length(x) + length(y) = 0 then 1.0 else 2.0 * least(length(x), length(y)) / (length(x) + length(y)) end::double, 6) as length_bound, round(case when length(x) + length(y) = 0 then 1.0 else 2.0 * ({_multi}) / (length(x) + length(y)) end::double, 6) as multiset_bound from xy")
def _bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _digit_rows(spark, sf_dir).select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "x", "y", r6(N.length_bound(F.col("x"), F.col("y"))).alias("length_bound"), r6(N.multiset_bound(F.col("x"), F.col("y"))).alias("multiset_bound"))


@query("numeral_exact_cases", _xy + " select case when x = y then 'equal' when x = '' or y = '' then 'one empty' else 'compare' end as way, count(*) as pairs from xy group by 1")
def _cases(spark: SparkSession, sf_dir: str) -> DataFrame:
    x, y = F.col("x"), F.col("y")
    return _digit_rows(spark, sf_dir).groupBy(F.when(x == y, "equal").when((x == "") | (y == ""), "one empty").otherwise("compare").alias("way")).agg(F.count("*").alias("pairs"))
