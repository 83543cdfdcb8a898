"""The ten used features and the potential ones, from native expressions and models of the cleaned seed corpus."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.functions import native as N
from pairsieve.functions.numerals import numeral_similarity
from pairsieve.operators import aligner as A
from pairsieve.operators import gramarrays as R
from pairsieve.operators import lexical as L
from pairsieve.operators.storage import written
from pairsieve.spec import PairSpec

#: What a feature is worth when no model could score the side: the floor of its model.
MISSING = {"align_cost": 13.8155, "lm_src_h": 7.0, "lm_tgt_h": 7.0, "lid1_src": 0.0, "lid1_tgt": 0.0, "lid2_src": 0.0, "lid2_tgt": 0.0, "char_en": 0.0, "char_fg": 0.0, "term_punct": -10.0, "numeral_sim": 0.0, "corpus_ok": 0.0}


def language_feature(df: DataFrame, side: str, expected: str, model: DataFrame) -> DataFrame:
    """pair_id, lid1_<side>: reliability if the detector finds the expected language, else 0."""
    seen = L.detect_char_language(df, "pair_id", side, model)
    return seen.select("pair_id", L.gate(F.col("lang_pred"), F.col("reliability"), F.lit(expected)).alias(f"lid1_{side}"))


def second_language_feature(df: DataFrame, side: str, expected: str, model: DataFrame) -> DataFrame:
    """pair_id, lid2_<side>: probability if the second detector finds the expected language, else 0."""
    seen = L.detect_byte_language(df, "pair_id", side, model)
    return seen.select("pair_id", L.gate(F.col("lang_pred"), F.col("probability"), F.lit(expected)).alias(f"lid2_{side}"))


def alignment_feature(df: DataFrame, seed: DataFrame, sweeps: int = 2) -> DataFrame:
    """``df`` with the align_cost of :func:`extract_features` alone."""
    cost = written(A.align_both(seed, df, sweeps), "shard")
    return df.join(cost, "pair_id", "left").withColumn("align_cost", F.coalesce("align_cost", F.lit(MISSING["align_cost"])))


def extract_features(df: DataFrame, seed: DataFrame, spec: PairSpec, other_languages: DataFrame | None = None, aligner: str = "sampled", sweeps: int = 2, merges: int = 37_000, max_order: int = 20, eps: float = 0.002) -> DataFrame:
    """``df`` with all fifteen features.  ``seed``: the cleaned parallel text that all models learn from.

    ``aligner`` sampled: links of both directions, priors from the symmetrised links, one sweep
    over ``df``, the mean cost of both directions; em: the lexical table alone.  The language models are of
    subwords, grown to at most ``max_order`` and pruned at ``eps``.

    ``other_languages`` (lang, text) widens the detector beyond the two sides of the pair.
    All feature shards are keyed by pair_id, so their joins share one partitioning.
    """
    df, seed = written(df.select("pair_id", "src", "tgt", *[c for c in df.columns if c not in ("pair_id", "src", "tgt")])), written(seed.select("pair_id", "src", "tgt"))
    sides = seed.select(F.lit(spec.src_lang).alias("lang"), F.col("src").alias("text")).unionByName(seed.select(F.lit(spec.tgt_lang).alias("lang"), F.col("tgt").alias("text")))
    if other_languages is not None:
        sides = sides.unionByName(other_languages.select("lang", "text"))
    detector = written(L.train_char_language(sides, "text", "lang"), "detector")
    second = written(L.train_byte_language(sides, "text", "lang"), "second_detector")
    shards = [A.align_both(seed, df, sweeps) if aligner == "sampled" else L.align_costs(seed, [df])[0]]
    for side, expected in (("src", spec.src_lang), ("tgt", spec.tgt_lang)):
        shards.append(R.entropies_of(seed, side, df, merges, max_order, eps).select("pair_id", F.col("per_token").alias(f"lm_{side}_h")))
        shards.append(language_feature(df, side, expected, detector))
        shards.append(second_language_feature(df, side, expected, second))
    out = numeral_similarity(N.native_features(df, spec))
    for shard in [written(x, "shard") for x in shards]:
        out = out.join(shard, "pair_id", "left")
    out = out.withColumns({f: F.coalesce(F.col(f).cast("double"), F.lit(v)) for f, v in MISSING.items()})
    a, b = F.col("lm_src_h"), F.col("lm_tgt_h")
    return written(out.withColumns({"lm_avg": (a + b) / 2, "lm_max": F.greatest(a, b), "lm_absdiff": F.abs(a - b)}), "features")
