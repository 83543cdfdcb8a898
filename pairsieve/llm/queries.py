"""Registered queries of the corpus operators: whole tables, production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.llm import decontaminate, idfiles, jaccard, langid, packing, quality, secretscan, separators, surrogates, toxicity


#: Key of the surrogates of the given, invented tables; real data need a secret one.
TABLES_KEY = "invented-tables"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def residue(modulus: int):
    """crc32 of doc_id as text, modulo ``modulus``."""
    return F.crc32(F.col("doc_id").cast("string")) % modulus


def op1_separator_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return separators.token_counts(table(spark, sf_dir, "documents"))


def op2_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return surrogates.replace_entities(table(spark, sf_dir, "documents").select("doc_id", "text"), TABLES_KEY)[0]


def op3_secret_ownership(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secretscan.scan(table(spark, sf_dir, "documents"))[0]


def op4_output_codes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(table(spark, sf_dir, "documents"), F.coalesce(residue(4) == 2, F.lit(False)))


def op5_latent_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op6_dictionary_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    return idfiles.id_digest(table(spark, sf_dir, "documents"))


def op7_jaccard_regions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.jaccard_components(table(spark, sf_dir, "documents"))


def op8_factorization_machine(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.judge(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), F.coalesce(residue(3) == 1, F.lit(False)))


def op9_exact_complement(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"))


def op10_adaptive_thresholds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judge(table(spark, sf_dir, "documents")).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = [op1_separator_scan, op2_surrogates, op3_secret_ownership, op4_output_codes, op5_latent_decontamination, op6_dictionary_ids, op7_jaccard_regions, op8_factorization_machine, op9_exact_complement, op10_adaptive_thresholds]
    return {f.__name__: f for f in found}
