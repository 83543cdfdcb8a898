"""All registered queries and their SQL twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.functions.native import product_score
from pairsieve.plans import basic, extra, learned, methods, models, published, relational, surface  # noqa: F401


def queries():
    return dict(basic.QUERIES)


def oracle_sql():
    return dict(basic.SQL)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The crawled pairs that a word budget buys, best product score first."""
    from pairsieve.operators.select import select_by_word_budget

    scored = basic.features(spark, sf_dir, "A").filter("corpus = 'crawl'").withColumn("final", F.round(product_score(F.col("score")), 5))
    return select_by_word_budget(scored, 2000, "final").select("pair_id", "src", "tgt", "final", "src_words")
