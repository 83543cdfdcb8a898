"""Written tables that cut lineage: other executors can read them, and a lost one costs no recomputation."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_path(spark: SparkSession, name: str) -> str:
    """A new path under spark.checkpoint.dir; only where that is unset (tests) under a local folder."""
    base = spark.conf.get("spark.checkpoint.dir", "") or None
    if base is None:
        base = "file://" + tempfile.mkdtemp(prefix="pairsieve-")
        spark.conf.set("spark.checkpoint.dir", base)
    at = spark._jvm.org.apache.hadoop.fs.Path(base)  # without a scheme: of the default file system
    base = at.getFileSystem(spark._jsc.hadoopConfiguration()).makeQualified(at).toString()
    return f"{base.rstrip('/')}/table-{uuid.uuid4().hex}/{name}"


def written(df: DataFrame, name: str = "t") -> DataFrame:
    """``df`` written as parquet to the shared folder and read again with its schema."""
    path = shared_path(df.sparkSession, name)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._pairsieve_path = path
    return out


def dropped(*tables: DataFrame) -> None:
    """Deletes tables of :func:`written` that nothing reads any more."""
    for df in tables:
        path = getattr(df, "_pairsieve_path", None)
        if path:
            at = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(at, True)


#: Rows of a table that may be broadcast.
FEW = 2_000_000


def few(df: DataFrame, limit: int = FEW) -> DataFrame:
    """Marks a written table for broadcast if it has at most ``limit`` rows; else the planner shuffles it."""
    return F.broadcast(df) if df.limit(limit + 1).count() <= limit else df
