"""Corpus-level BLEU as counts and one final row."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.functions.native import tokens


def ngrams(t, n: int):
    return F.when(F.size(t) >= n, F.transform(F.sequence(F.lit(0), F.size(t) - n), lambda i: F.array_join(F.slice(t, i + 1, n), " "))).otherwise(F.array().cast("array<string>"))


def _numbered(n: int):
    return lambda g: F.struct(F.lit(n).alias("n"), g.alias("g"))


def bleu(df: DataFrame, hyp: str, ref: str, key: str = "pair_id", order: int = 4) -> DataFrame:
    """One row: bleu (0-100) and the clipped precisions; n-grams are clipped within a pair."""
    t = df.select(F.col(key).alias("k"), tokens(F.col(hyp)).alias("h"), tokens(F.col(ref)).alias("r"))
    grams = lambda c: t.select("k", F.explode(F.concat(*[F.transform(ngrams(F.col(c), n), _numbered(n)) for n in range(1, order + 1)])).alias("x")).groupBy("k", "x.n", "x.g").agg(F.count("*").alias(c))
    hits = grams("h").join(grams("r"), ["k", "n", "g"], "left").groupBy("n").agg(F.sum(F.least("h", F.coalesce("r", F.lit(0)))).alias("m"), F.sum("h").alias("t"))
    size = t.agg(F.sum(F.size("h")).alias("hl"), F.sum(F.size("r")).alias("rl"))
    p = hits.agg(F.avg(F.log(F.col("m") / F.col("t"))).alias("lp"), F.min("m").alias("least"), F.count("*").alias("orders"), *[F.round(F.max(F.when(F.col("n") == n, F.col("m") / F.col("t"))), 6).alias(f"p{n}") for n in range(1, order + 1)])
    score = F.when((F.col("least") > 0) & (F.col("orders") == order), 100 * F.exp(F.least(F.lit(0.0), 1 - F.col("rl") / F.col("hl")) + F.col("lp"))).otherwise(F.lit(0.0))
    return p.crossJoin(size).select(F.round(score, 4).alias("bleu"), *[f"p{n}" for n in range(1, order + 1)], "hl", "rl")  # one row each
