"""Queries of the alignment filter's parts (tokens, links of both directions, priors) and of the variable-order models."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.functions.native import WORD, cut_words, words
from pairsieve.operators import aligner as A
from pairsieve.operators import gramarrays as R
from pairsieve.operators import lexical as L
from pairsieve.operators import ngram as G
from pairsieve.operators.lexblocks import repeated
from pairsieve.operators.storage import shared_path, written
from pairsieve.plans.basic import query
from pairsieve.plans.learned import _cleaned, clean
from pairsieve.sources.bitext import table

_cut = lambda c: f"list_transform(list_filter(regexp_extract_all(lower({c}), '{WORD}'), lambda w: w <> ''), lambda w: w[1:10])"
_tokens = f"{_cleaned}, t0 as materialized (select pair_id, es, fs from (select pair_id, {_cut('src')} as es, {_cut('tgt')} as fs from seed) where len(es) > 0 and len(fs) > 0)"


def _direction(name: str, a: str, b: str) -> str:
    """Best links by one round of expectation: every word of ``b`` takes one of ``a``."""
    return f"""x{name} as materialized (select pair_id, j - 1 as j, i - 1 as i, {b}[j] as f, {a}[i] as e, len({a}) as n from (select pair_id, es, fs, j, unnest(generate_series(1, len({a}))) as i from (select pair_id, es, fs, unnest(generate_series(1, len({b}))) as j from t0))),
c{name} as materialized (select e, f, sum(1.0::double / n) as c from x{name} group by all), m{name} as materialized (select e, f, c / sum(c) over (partition by e) as t from c{name}),
l{name} as materialized (select pair_id, arg_min(i, (-round(t, 8), i)) as i, j from x{name} join m{name} using (e, f) group by pair_id, j)"""


_links = f"{_tokens}, {_direction('f', 'es', 'fs')}, {_direction('b', 'fs', 'es')}, back as (select pair_id, j as i, i as j from lb), both as materialized (select pair_id, i, j from lf intersect select pair_id, i, j from back)"
_links = _links.replace("both as", "inter as")


def seed_links(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """The cleaned seed, and its links forward and backward as arrays of places."""
    seed = written(clean(s, d).select("pair_id", "src", "tgt"), "seed")

    joined = repeated(seed)

    def one(df: DataFrame) -> DataFrame:
        if not joined:
            return L.first_links(df, 10, words)
        pairs = written(L.cooccurrences(df, 10, cut_words), "pairs")
        return L.best_links(pairs.drop("n"), L.em_round(pairs.select("pair_id", "j", "f", "n", "e"), None))

    back = one(seed.select("pair_id", F.col("tgt").alias("src"), F.col("src").alias("tgt"))).select("pair_id", F.col("j").alias("i"), F.col("i").alias("j"))
    listed = lambda t: written(t.groupBy("pair_id").agg(F.array_sort(F.collect_list(F.struct(F.col("i").cast("int").alias("i"), F.col("j").cast("int").alias("j")))).alias("links")), "links")
    return seed, listed(one(seed)), listed(back)


def _flat(links: DataFrame) -> DataFrame:
    return links.select("pair_id", F.explode("links").alias("x")).select("pair_id", F.col("x.i").cast("long").alias("i"), F.col("x.j").cast("long").alias("j"))


def _rule(rule: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        _, f, b = seed_links(s, d)
        return _flat(A.symmetrise(f, b, rule))

    return run


def _priors(name: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        seed, f, b = seed_links(s, d)
        return getattr(A.symmetrised_priors(seed, written(A.symmetrise(f, b), "both"))[0], name)

    return run


query("tokens_seed", f"{_tokens} select pair_id, array_to_string(es, ' ') as es, array_to_string(fs, ' ') as fs from t0")(lambda s, d: A.start(clean(s, d)).select("pair_id", F.array_join("es", " ").alias("es"), F.array_join("fs", " ").alias("fs")))
query("links_intersection", f"{_links} select * from inter")(_rule("intersection"))
query("links_union", f"{_links} select pair_id, i, j from lf union select pair_id, i, j from back")(_rule("union"))
query("links_grow")(_rule("grow"))
query("links_grow_final")(_rule("grow_final"))
query("priors_lexical", f"{_links}, w as (select pair_id, j - 1 as j, es, fs[j] as f from (select pair_id, es, fs, unnest(generate_series(1, len(fs))) as j from t0)) select coalesce(es[i + 1], '') as e, f, count(*) as c from w left join inter using (pair_id, j) group by all")(_priors("lexical"))
query("priors_fertility", f"{_links}, w as (select pair_id, i - 1 as i, es[i] as e from (select pair_id, es, unnest(generate_series(1, len(es))) as i from t0)), n as (select pair_id, i, e, count(inter.j) as k from w left join inter using (pair_id, i) group by all) select e, least(k, 4) as k, count(*) as c from n group by all")(
    lambda s, d: _priors("fertility")(s, d).withColumn("k", F.col("k").cast("long"))
)
query("priors_jump", f"{_links}, n as (select i - lag(i) over (partition by pair_id order by j) as d from inter) select greatest(-8, least(8, d)) as d, count(*) as c from n where d is not null group by 1")(lambda s, d: _priors("jump")(s, d).withColumn("d", F.col("d").cast("long")))


@query("priors_saved", f"{_links}, w as (select pair_id, j - 1 as j, es, fs[j] as f from (select pair_id, es, fs, unnest(generate_series(1, len(fs))) as j from t0)) select count(*) as rows_, sum(c)::bigint as links from (select coalesce(es[i + 1], '') as e, f, count(*) as c from w left join inter using (pair_id, j) group by all)")
def _saved(s: SparkSession, d: str) -> DataFrame:
    """Priors written to a folder and read again."""
    seed, f, b = seed_links(s, d)
    path = shared_path(s, "priors")
    A.save_priors(A.symmetrised_priors(seed, written(A.symmetrise(f, b), "both"))[0], path)
    return A.load_priors(s, path).lexical.agg(F.count("*").alias("rows_"), F.sum("c").alias("links"))


@query("lm_orders")
def _orders(s: SparkSession, d: str) -> DataFrame:
    """stage, n, grams: n-grams of each order after growing and after pruning, on subwords of the cleaned seed."""
    seed = clean(s, d)
    text = written(G.subwords(seed, "pair_id", "src", G.learn_merges(G.word_counts(seed, "src"))), "subwords")
    grown = G.grow(text)
    rows = [(stage, n, t.count()) for stage, tables in (("grown", grown), ("pruned", G.prune(grown))) for n, t in enumerate(tables, 1)]
    return s.createDataFrame(rows, "stage string, n int, grams long")


@query("lm_word_entropy")
def _words(s: SparkSession, d: str) -> DataFrame:
    """pair_id, per_token, per_word: entropies of the seed's sources under their own subword model."""
    seed = written(clean(s, d).select("pair_id", "src"), "seed")
    return R.entropies_of(seed, "src", seed).select("pair_id", F.round("per_token", 5).alias("per_token"), F.round("per_word", 5).alias("per_word"))


@query("lid2_gated")
def _second(s: SparkSession, d: str) -> DataFrame:
    """doc_id, lang_pred, lid2: the second detector over all documents."""
    docs = table(s, d, "documents").select("doc_id", "lang", "text")
    seen = L.detect_byte_language(docs, "doc_id", "text", L.train_byte_language(docs, "text", "lang"))
    return docs.join(seen, "doc_id").select("doc_id", "lang_pred", L.gate(F.col("lang_pred"), F.col("probability"), F.col("lang")).alias("lid2"))


query("byte_gram_counts", "with b as (select regexp_extract_all(hex(encode(lower(text))), '..') as b from documents where text is not null), g as (select unnest(list_concat(b, list_transform(generate_series(1, len(b) - 1), lambda i: b[i] || b[i + 1]))) as g from b) select g, count(*) as c from g group by g")(
    lambda s, d: L.byte_grams(table(s, d, "documents").select("text").filter("text is not null"), "text", 2).groupBy("g").agg(F.count("*").alias("c"))
)
