"""Stand-in for translation systems: a lexical table learnt from a selected sample glosses held-out sentences."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.functions.native import tokens
from pairsieve.operators.bleu import bleu
from pairsieve.operators.lexical import ibm1


def gloss(held_out: DataFrame, table: DataFrame) -> DataFrame:
    """pair_id, hyp: each source word replaced by its likeliest translation, else kept."""
    best = table.groupBy("e").agg(F.max_by("f", F.struct("t", "f")).alias("f"))
    words = held_out.select("pair_id", F.posexplode(tokens(F.lower("src"))).alias("i", "e"))
    said = words.join(best, "e", "left").select("pair_id", "i", F.coalesce("f", "e").alias("w"))
    return said.groupBy("pair_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("i", "w"))), lambda x: x["w"]), " ").alias("hyp"))


def proxy_bleu(sample: DataFrame, held_out: DataFrame, ref: str = "tgt_true", rounds: int = 3) -> DataFrame:
    """One row of BLEU of the glosses of ``held_out`` by a table learnt from ``sample``."""
    table = ibm1(sample, rounds, length=40)
    return bleu(held_out.select("pair_id", ref).join(gloss(held_out, table), "pair_id"), "hyp", ref)
