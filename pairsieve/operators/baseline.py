"""A scorer of adequacy and fluency, stand-in for the shared task's own: seed pairs against shuffles of themselves."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from pairsieve.operators.lexical import align_costs
from pairsieve.operators.ngram import entropy, fixed_order, marked_words
from pairsieve.operators.scorers import fit_logistic
from pairsieve.operators.storage import written

SIGNS = ["adequacy", "fluency_src", "fluency_tgt"]


def shuffled(pairs: DataFrame) -> DataFrame:
    """Each source with the target of the pair that follows it by a hash of its number, and that target with its words in reverse for every other pair."""
    slot = F.xxhash64("pair_id")
    n = 64
    dealt = pairs.withColumns({"slice": F.pmod(slot, F.lit(n)), "h": slot})
    w = W.partitionBy("slice").orderBy("h", "pair_id")
    moved = dealt.withColumn("other", F.coalesce(F.lead("tgt").over(w), F.first("tgt").over(w)))
    words = F.array_join(F.reverse(F.split("other", " ")), " ")
    return moved.select((-F.col("pair_id") - 1).alias("pair_id"), "src", F.when(F.col("h") % 2 == 0, words).otherwise(F.col("other")).alias("tgt"))


def signs(dfs: list[DataFrame], seed: DataFrame) -> list[DataFrame]:
    """pair_id and SIGNS of each of ``dfs``: lexical translation cost and bigram entropies under models of ``seed``, which are learnt once."""
    outs = [written(cost.withColumnRenamed("align_cost", "adequacy"), "adequacy") for cost in align_costs(seed, dfs)]
    for side in ("src", "tgt"):
        model = fixed_order(marked_words(seed, "pair_id", side), 2)
        outs = [out.join(entropy(marked_words(df, "pair_id", side), "pair_id", model).withColumnRenamed("entropy", f"fluency_{side}"), "pair_id", "full") for out, df in zip(outs, dfs, strict=True)]
    return [out.na.fill({"adequacy": 13.8155, "fluency_src": 7.0, "fluency_tgt": 7.0}) for out in outs]


def adequacy_fluency(seed: DataFrame, df: DataFrame) -> DataFrame:
    """``df`` with ``p``: how much a pair looks like one of ``seed`` rather than a shuffle of them."""
    seed = written(seed.select("pair_id", "src", "tgt"), "seed")
    rows = seed.withColumn("label", F.lit(1)).unionByName(shuffled(seed).withColumn("label", F.lit(0)))
    learn, mine = signs([rows, df], seed)
    scorer = fit_logistic(learn.join(rows.select("pair_id", "label"), "pair_id"), SIGNS)
    return df.join(scorer.score(mine).select("pair_id", "p"), "pair_id", "left").na.fill({"p": 0.0})
