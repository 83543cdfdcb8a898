"""Sentence pairs derived from the given tables, with known truth.

The corpora exist to exercise the methods: a source sentence is rendered in another script
letter by letter, and a fixed rule of document and sentence numbers decides which pairs are
spoilt, and how.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from pairsieve.spec import LATIN, PAIRS, PairSpec


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def sentences(docs: DataFrame) -> DataFrame:
    """doc_id, lang, sent_no, line."""
    cut = F.split(_lined(F.col("text")), "\n")
    return docs.select("doc_id", "lang", F.posexplode(cut).alias("sent_no", "line"))


def _lined(text):
    return F.replace(text, F.lit(". "), F.lit(".\n"))


def _kind(doc, no):
    """How the pair of a sentence is spoilt; of seed documents only some kinds."""
    kind0 = (doc * 7 + no * 3) % 10
    return F.when(doc % 5 != 0, kind0).when(kind0 == 8, 8).when(kind0 == 9, 3).otherwise(0).cast("int")


def _source(doc, no, line):
    """The source of a sentence: every other one, and those whose numbers are spoilt, begin with a number."""
    numbered = (no % 2 == 0) | (_kind(doc, no) == 6)
    return F.when(numbered, F.concat(F.lit("No "), (doc + 11).cast("string"), F.lit(" "), line)).otherwise(line)


def render(c, spec: PairSpec):
    """Lower-cased text in the script of ``spec``."""
    return F.translate(F.lower(c), LATIN + "0123456789" * bool(spec.native_digits), spec.letters + spec.native_digits)


def ranked(ids: DataFrame, width: int = 65_536) -> DataFrame:
    """doc_id, rk: place of each id among all, from 0.  Ids are numbered in slices, and slices by their counts, so no task sorts all ids."""
    slices = ids.withColumn("slice", F.floor(F.col("doc_id") / width))
    counts = slices.groupBy("slice").agg(F.count("*").alias("n"))
    before = counts.select("slice", (F.sum("n").over(W.orderBy("slice")) - F.col("n")).alias("before"))  # a row a slice
    inside = F.row_number().over(W.partitionBy("slice").orderBy("doc_id")) - 1
    return slices.withColumn("inside", inside).join(before, "slice").select("doc_id", (F.col("before") + F.col("inside")).cast("long").alias("rk"))


def bitext(spark: SparkSession, sf_dir: str, pair: str, variant: str = "") -> DataFrame:
    """pair_id, corpus, lang_pair, kind, src, tgt, tgt_true, is_parallel of pair A or B."""
    spec = PAIRS[pair]
    # whole documents meet their facts before they are cut, so sentences are never shuffled; ids are ranked without texts
    docs = table(spark, sf_dir, "documents").filter("text is not null")
    ids = docs.filter("lang = 'en'").select("doc_id")
    first = F.split(_lined(F.col("text")), "\n", 2)[0]
    heads = docs.filter("lang = 'en'").select("doc_id", render(_source(F.col("doc_id"), F.lit(0), first), spec).alias("head"))
    ranks = ranked(ids)
    total = ranks.agg(F.count("*").alias("total"))
    after = ranks.join(F.broadcast(total)).select("doc_id", ((F.col("rk") + 1) % F.col("total")).alias("next"))  # one row
    nxt = after.join(ranks.join(heads, "doc_id").select(F.col("rk").alias("next"), F.col("head").alias("next_head")), "next").select("doc_id", "next_head")
    foreign = ranked(docs.filter("lang <> 'en'").select("doc_id"))
    other = foreign.join(docs.filter("lang <> 'en'").select("doc_id", first.alias("other")), "doc_id").select("rk", "other")
    n = foreign.agg(F.count("*").alias("n_other"))
    facts = nxt.crossJoin(F.broadcast(n)).withColumn("rk", F.col("doc_id") % F.col("n_other")).join(other, "rk", "left")
    # dealt by id, as a table may be one row group, which one task reads
    en = docs.filter("lang = 'en'").select("doc_id", "text").repartition("doc_id").join(facts, "doc_id").withColumn("lines", F.split(_lined(F.col("text")), "\n"))
    x = F.posexplode(F.arrays_zip(F.col("lines"), F.slice("lines", 2, F.size("lines")))).alias("sent_no", "x")  # a line and the one after it
    en = en.select("doc_id", "next_head", "other", x).select("doc_id", "next_head", "other", "sent_no", F.col("x")["lines"].alias("line"), F.col("x")["1"].alias("after"))
    seed = F.col("doc_id") % 5 == 0
    en = en.withColumn("corpus", F.when(seed, "seed").otherwise("crawl")).withColumn("kind", _kind(F.col("doc_id"), F.col("sent_no")))
    en = en.withColumn("src", _source(F.col("doc_id"), F.col("sent_no"), F.col("line")))
    en = en.withColumn("tgt_true", render(F.col("src"), spec))
    en = en.withColumn("next_line", render(_source(F.col("doc_id"), F.col("sent_no") + 1, F.col("after")), spec))
    words = F.split("tgt_true", " ")
    renumbered = render(F.concat(F.lit("No "), (F.col("doc_id") * 3 + 12).cast("string"), F.lit(" "), F.col("line")), spec)
    k = F.col("kind")
    tgt = (
        F.when(k == 2, F.coalesce("next_line", "next_head"))
        .when(k == 3, F.col("next_head"))
        .when(k == 4, F.col("src"))
        .when(k == 5, F.col("other"))
        .when(k == 6, renumbered)
        .when(k == 7, F.concat(F.lit("<p>"), F.col("tgt_true"), F.lit("</p>")))
        .when(k == 8, F.array_join(F.slice(words, 1, F.greatest(F.lit(1), F.floor(F.size(words) / 4)).cast("int")), " "))
        .when(k == 9, F.replace(F.col("tgt_true"), F.lit(" "), F.lit("! ")))
        .otherwise(F.col("tgt_true"))
    )
    out = en.withColumn("tgt", tgt)
    if variant == "mixed":  # foreign text on the English side
        out = out.withColumn("src", F.when((k == 4) & (F.col("doc_id") % 2 == 1), F.col("tgt_true")).otherwise(F.col("src")))
    if variant == "swap":  # neighbouring target words change places
        w = F.split("tgt", " ")
        swapped = F.transform(w, lambda x, i: F.coalesce(F.get(w, F.when(i % 2 == 0, i + 1).otherwise(i - 1)), x))
        out = out.withColumn("tgt", F.array_join(swapped, " "))
    return out.select((F.col("doc_id") * 100000 + F.col("sent_no")).alias("pair_id"), "corpus", F.lit(pair).alias("lang_pair"), "kind", "src", "tgt", "tgt_true", (F.col("tgt") == F.col("tgt_true")).cast("int").alias("is_parallel"))


def numeral_pairs(spark: SparkSession, sf_dir: str, pair: str = "A") -> DataFrame:
    """Sentences of numbers rendered from lineitem; all columns together identify a row."""
    d = F.date_format("l_shipdate", "yyyy-MM-dd")
    qty = F.col("l_quantity").cast("int")
    src = F.concat_ws(" ", F.lit("order"), F.col("l_orderkey").cast("string"), F.lit("quantity"), qty.cast("string"), F.lit("shipped"), d)
    y, m, dd = F.year("l_shipdate").cast("string"), F.date_format("l_shipdate", "MM"), F.date_format("l_shipdate", "dd")
    short = lambda c: F.regexp_replace(c, "^0", "")
    m2, d2 = (F.when(F.col("l_linestatus") == "F", short(c)).otherwise(c) for c in (m, dd))
    date = F.when(F.col("l_returnflag") == "R", F.concat_ws("-", d2, m2, y)).otherwise(F.concat_ws("-", y, m2, d2))
    more = F.when(F.col("l_linenumber") == 7, qty + 1).otherwise(qty)
    tgt = F.concat_ws(" ", F.lit("order"), F.col("l_orderkey").cast("string"), F.lit("quantity"), more.cast("string"), F.lit("shipped"), date)
    return table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", src.alias("src"), render(tgt, PAIRS[pair]).alias("tgt"))


def page_paragraphs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, para_no, para: the paragraphs of the pages, tags kept."""
    return table(spark, sf_dir, "pages").select("page_id", F.posexplode(F.regexp_extract_all("html", F.lit("<p>(.*?)</p>"), F.lit(0))).alias("para_no", "para"))


def turn_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """conv_id, turn, src, tgt: a turn and the next one of its conversation."""
    w = W.partitionBy("conv_id").orderBy("turn", "role", "text")
    return table(spark, sf_dir, "conversations").select("conv_id", "turn", F.col("text").alias("src"), F.lead("text").over(w).alias("tgt")).filter("tgt is not null")
