"""Shared pieces of the corpus operators: words, hashes, shared storage, joins by checked size."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import time
import uuid
from collections.abc import Callable, Iterator
from contextvars import ContextVar
from functools import partial

import numpy as np
import pyarrow as pa
from py4j.protocol import Py4JError
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Rows that may be broadcast as a set of ids (16 MB of longs).
BROADCAST_IDS = 1_000_000


def mix(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: spreads every input bit over the whole word."""
    h = (h ^ (h >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    h = (h ^ (h >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return h ^ (h >> np.uint64(32))


def window_hashes(hashes: np.ndarray, width: int) -> np.ndarray:
    """Hash of each run of ``width`` words, order-sensitive; empty if there are fewer words."""
    n = len(hashes) - width + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for j in range(width):
        out = (out * np.uint64(0x9E3779B97F4A7C15)) + (hashes[j : j + n] ^ np.uint64(0xA0761D6478BD642F * (j + 1) % 2**64))
        out ^= out >> np.uint64(29)
    return mix(out)


def shared_dir(spark: SparkSession) -> str:
    """A new folder name under the shared folder of the cluster (spark.checkpoint.dir), as a full URI.

    A folder without a scheme is one of the default file system, as for Spark itself.
    """
    base = spark.conf.get("spark.checkpoint.dir") if _is_set(spark, "spark.checkpoint.dir") else None
    if not base:  # a session without a cluster, as in tests
        base = "file://" + tempfile.mkdtemp(prefix="pairsieve-")
        spark.conf.set("spark.checkpoint.dir", base)
    path = spark._jvm.org.apache.hadoop.fs.Path(base)
    full = path.getFileSystem(spark._jsc.hadoopConfiguration()).makeQualified(path).toString()
    return f"{full.rstrip('/')}/pairsieve-{uuid.uuid4().hex}"


def _is_set(spark: SparkSession, key: str) -> bool:
    try:
        return bool(spark.conf.get(key))
    except Exception:  # the setting has no value and no default
        return False


#: Tables written since the innermost :func:`settle` began.
_HELD: ContextVar[list[DataFrame] | None] = ContextVar("held", default=None)


#: Seconds between two times that the driver gives memory back, and the last such time.
RELIEVED_EVERY, _relieved = 3.0, [0.0]


def relieve(spark: SparkSession) -> str:
    """Returns free memory of the driver's JVM to the system, and says what that was; empty where it cannot.

    Each plan and the code made for it leave garbage in the heap and gaps in the C library's arenas, which the JVM
    keeps otherwise, so a driver that runs many plans would hold ever more.
    """
    jvm, array = spark._jvm, spark.sparkContext._gateway.new_array
    jvm.System.gc()
    lang = jvm.java.lang

    def of(kind, *values):
        out = array(kind, len(values))
        for i, v in enumerate(values):
            out[i] = v
        return out

    try:  # a command of JVMs on Linux; through the interface, as the class behind it is not open
        kinds = [lang.Class.forName(c) for c in ("javax.management.ObjectName", "java.lang.String", "[Ljava.lang.Object;", "[Ljava.lang.String;")]
        invoke = lang.Class.forName("javax.management.MBeanServer").getMethod("invoke", of(lang.Class, *kinds))
        command = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand")
        server = lang.management.ManagementFactory.getPlatformMBeanServer()
        return invoke.invoke(server, of(lang.Object, command, "systemTrimNativeHeap", of(lang.Object), of(lang.String)))
    except (Py4JError, TypeError):
        return ""


def materialise(df: DataFrame, name: str = "t", partition_by: str | None = None) -> DataFrame:
    """Writes ``df`` to the shared folder and reads it again: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}"
    schema = df.schema
    (df.write.partitionBy(partition_by) if partition_by else df.write).parquet(path)
    if time.monotonic() - _relieved[0] > RELIEVED_EVERY:
        relieve(spark)
        _relieved[0] = time.monotonic()
    out = spark.read.schema(schema).parquet(path)
    out._pairsieve_path = path
    if (held := _HELD.get()) is not None:
        held.append(out)
    return out


def discard(*tables: DataFrame) -> None:
    """Deletes materialised tables that nothing reads any more."""
    for df in tables:
        path = getattr(df, "_pairsieve_path", None)
        if path:
            jvm = df.sparkSession._jvm
            p = jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(p, True)


def settle(make: Callable[[], DataFrame], name: str = "t") -> DataFrame:
    """What ``make`` returns, materialised; the tables that it materialised on the way are deleted."""
    outer = _HELD.set([])
    out = None
    try:
        out = materialise(make(), name)
    finally:
        written = _HELD.get()
        _HELD.reset(outer)
        discard(*[t for t in written if t is not out])
    if (held := _HELD.get()) is not None:
        held.append(out)
    return out


def small(df: DataFrame, limit: int = BROADCAST_IDS) -> DataFrame:
    """Marks ``df`` for broadcast if it has at most ``limit`` rows; else the planner shuffles it."""
    return F.broadcast(df) if df.limit(limit + 1).count() <= limit else df


def drop_ids(docs: DataFrame, ids: DataFrame, key: str = "doc_id") -> DataFrame:
    """``docs`` without the rows whose ``key`` (null too) is in ``ids`` (one column, materialised)."""
    gone = small(ids.select(F.col(key).alias("__gone")))
    return docs.join(gone, docs[key].eqNullSafe(gone["__gone"]), "left_anti")


#: Column of a row's own key while a stage decides on rows.
ROW = "__row"


def with_rows(docs: DataFrame) -> DataFrame:
    """``docs`` with a key of each row, which is the same however often and by whatever tasks it is read.

    Rows of Parquet files are told by file and place in it, so such input is not written again; other input is.
    """
    # a filter or an explosion may repeat or move rows of a file, so only whole files will do
    if docs._jdf.queryExecution().analyzed().nodeName() == "LogicalRelation":
        try:
            meta = docs.metadataColumn("_metadata")
            placed = docs.withColumns({"__file": meta["file_path"], ROW: meta["row_index"]})
        except AnalysisException:  # files of a kind without places of rows
            placed = None
        if placed is not None:
            files = placed.select("__file").distinct().withColumn("__number", F.row_number().over(W.orderBy("__file")))  # a row a file, of which Spark itself keeps a list
            place = F.shiftleft(F.col("__number").cast("long"), 40) + F.col(ROW)
            return placed.join(small(materialise(files, "files")), "__file").select(*[docs[c] for c in docs.columns], place.alias(ROW))
    return materialise(docs.withColumn(ROW, F.monotonically_increasing_id()), "rows")


def by_row(rows: DataFrame) -> DataFrame:
    """``rows`` of :func:`with_rows` with the row key in place of doc_id, which may be null or repeated."""
    return rows.drop("doc_id").withColumnRenamed(ROW, "doc_id")


def drop_rows(rows: DataFrame, gone: Callable[[], DataFrame]) -> DataFrame:
    """``rows`` of :func:`with_rows` without those whose key is a doc_id that ``gone`` returns, and without the keys.

    Only the keys stay on disk, not the tables by which ``gone`` finds them.
    """
    return drop_ids(rows, settle(lambda: gone().select(F.col("doc_id").alias(ROW)), "gone"), ROW).drop(ROW)


def text_of(docs: DataFrame, *cols: str) -> DataFrame:
    """doc_id, text (null: empty) and ``cols`` of ``docs``; further columns are left out of the scan."""
    return docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("text"), *cols)


def batches(it: Iterator[pa.RecordBatch], rows: int = 256) -> Iterator[pa.RecordBatch]:
    """The same rows in slices of at most ``rows``, so that Python holds few texts at a time."""
    for batch in it:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def give_back() -> None:
    """Returns the free memory of this Python worker, which outlives its task, to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # a C library without it
        ctypes.CDLL(None).malloc_trim(0)


def _tidy(it: Iterator[pa.RecordBatch], fn: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Iterator[pa.RecordBatch]:
    try:
        yield from fn(it)
    finally:
        give_back()


def map_arrow(df: DataFrame, fn: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    return df.mapInArrow(partial(_tidy, fn=fn), schema)


def record_batch(schema: pa.Schema, *cols) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)
