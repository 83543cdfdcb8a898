"""Bitext and scores as files: tab-separated, JSON lines, partitioned parquet."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

#: A null is the character U+0000, so that it differs from an empty text.
TSV = {"sep": "\t", "quote": '"', "escape": '"', "quoteAll": "true", "emptyValue": "", "nullValue": "\u0000", "ignoreLeadingWhiteSpace": "false", "ignoreTrailingWhiteSpace": "false", "lineSep": "\n", "encoding": "UTF-8"}
PAIR = "pair_id long, src string, tgt string"


def write_tsv(df: DataFrame, path: str) -> None:
    df.select("pair_id", "src", "tgt").write.options(**TSV).csv(path)


def read_tsv(spark: SparkSession, path: str) -> DataFrame:
    """An explicit id ties the two sides; line numbers of split files would not be stable."""
    return spark.read.schema(PAIR).options(**{k: v for k, v in TSV.items() if k != "quoteAll"}).csv(path)


def write_json(df: DataFrame, path: str) -> None:
    df.write.option("compression", "gzip").json(path)


def read_json(spark: SparkSession, path: str, schema: str = PAIR) -> DataFrame:
    return spark.read.schema(schema).json(path)


def write_partitioned(df: DataFrame, path: str) -> None:
    """One folder a language pair and corpus, so that filters on them skip files."""
    df.write.partitionBy("lang_pair", "corpus").parquet(path)


def write_scores(df: DataFrame, path: str, score: str = "score") -> None:
    df.select("pair_id", score).write.parquet(path)


def write_aligned(df: DataFrame, path: str) -> None:
    """src.txt and tgt.txt under ``path``, line n of one with line n of the other, in the order of pair_id.

    One sort ranges over the cluster and each side is one file of its own name, as line numbers ask for.
    """
    spark = df.sparkSession
    for side in ("src", "tgt"):
        df.orderBy("pair_id").select(side).coalesce(1).write.text(f"{path}/_{side}")
        hadoop = spark._jvm.org.apache.hadoop.fs
        at = hadoop.Path(f"{path}/_{side}")
        store = at.getFileSystem(spark._jsc.hadoopConfiguration())
        part = next(f.getPath() for f in store.listStatus(at) if f.getPath().getName().startswith("part-"))
        store.rename(part, hadoop.Path(f"{path}/{side}.txt"))
