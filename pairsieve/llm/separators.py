"""Token counts of documents in flat token files that have no index.

A file is nothing but ids (2 bytes, little-endian); each document ends with a separator
id.  A file is cut into fixed byte ranges, dealt to tasks; such a block is searched for
separators in one vectorised comparison, without regard to its neighbours.  A block's
summary is associative: ids before its first separator, separators, ids after its last.
An exclusive prefix scan of the summaries over the blocks of a file gives each block the
ordinal of its first document and the ids which that has in earlier blocks, and so every
document's place and length, also where it spans many blocks.

Edge cases: an empty file or table has no documents; a document without ids counts 0;
ids after the last separator are a document that has not ended and are reported as such;
null text is empty; repeated rows and null doc_id are kept; further columns are ignored.
Ranges are read by their offsets, so a file may have any size; the writer begins a new one
at ``ids_per_file`` ids.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from pairsieve.llm.common import map_arrow, materialise, shared_dir, small, text_of
from pairsieve.llm.files import make_folder, read_range, write_file
from pairsieve.llm.tokens import tokenizer, vocabulary_path
from pairsieve.llm.vectors import text_batches

WIDTH = 2
#: Documents in one row of a scan, which bounds what a batch of rows can hold.
PART = 1024
#: Bytes of flat files for a task.
TASK_BYTES = 64 << 20


def _write(it: Iterator[pa.RecordBatch], path: str, separator: int, folder: str, ids_per_file: int) -> Iterator[pa.RecordBatch]:
    """Writes flat files; file, nth, doc_id of each document, in the order written."""
    tok, number, end = tokenizer(path, literal=True), TaskContext.get().partitionId(), np.array([separator], "<u2").tobytes()
    source = ((i, ids) for b in text_batches(it, 512) for i, ids in zip(b.column("doc_id").to_pylist(), tok.encode_batch(b.column("text").to_pylist()), strict=True))
    ahead = next(source, None)
    k = 0
    while ahead is not None:
        docs: list[int | None] = []

        def fill(out, docs=docs) -> None:
            nonlocal ahead
            n = 0
            while ahead is not None and (n == 0 or n + len(ahead[1]) // 4 < ids_per_file):
                out.write(np.frombuffer(ahead[1], "<u4").astype("<u2").tobytes() + end)
                docs.append(ahead[0])
                n += len(ahead[1]) // 4 + 1
                ahead = next(source, None)

        name = f"flat-{number:06d}-{k:04d}.ids"
        write_file(f"{folder}/{name}", fill)
        yield pa.RecordBatch.from_arrays([pa.array([name] * len(docs)), pa.array(np.arange(len(docs), dtype=np.int64)), pa.array(docs, pa.int64())], names=["file", "nth", "doc_id"])
        k += 1


def write_flat(docs: DataFrame, vocabulary: str = "word_bpe_49k.json", separator: int = 49407, ids_per_file: int = 128_000_000, folder: str | None = None) -> tuple[str, DataFrame]:
    """(folder of flat files, which document was written where).  The second is the writer's own log; the files have no index."""
    folder = folder or f"{shared_dir(docs.sparkSession)}/flat"
    make_folder(folder)  # an empty table writes no file
    fn = partial(_write, path=vocabulary_path(vocabulary), separator=separator, folder=folder, ids_per_file=ids_per_file)
    return folder, materialise(map_arrow(text_of(docs), fn, "file string, nth long, doc_id long"), "flat_log")


def block_table(spark: SparkSession, folder: str, block_ids: int = 1 << 20) -> DataFrame:
    """path, file, block, offset, length: byte ranges of the flat files of ``folder``; no file is opened for it."""
    step = WIDTH * block_ids
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.ids").load(folder).select("path", F.element_at(F.split("path", "/"), -1).alias("file"), "length").filter("length > 0")
    size = files.agg(F.sum("length")).first()[0] or 0
    cut = files.select("path", "file", "length", F.explode(F.expr(f"sequence(0L, (length - 1) div {step})")).alias("block"))
    rows = cut.select("path", "file", "block", (F.col("block") * step).alias("offset"), F.expr(f"least({step}, length - block * {step})").alias("length"))
    return rows.repartition(int(min(100_000, 1 + size // TASK_BYTES)))


SCAN = pa.schema([("file", pa.string()), ("block", pa.int64()), ("n", pa.int64()), ("n_sep", pa.int64()), ("head", pa.int64()), ("tail", pa.int64()), ("ordinal", pa.int64()), ("starts", pa.list_(pa.int32())), ("lengths", pa.list_(pa.int32()))])


def _lists(flat: np.ndarray, edges: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(edges, pa.int32()), pa.array(flat, pa.int32()))


def _scan(it: Iterator[pa.RecordBatch], separator: int) -> Iterator[pa.RecordBatch]:
    """Of each block: a row with its ids, separators, ids before the first and after the last; and
    rows of places and lengths of the documents that lie in it, PART a row, the first of them number ``ordinal`` of the block."""
    for b in it:
        for path, file, block, offset, length in zip(*[b.column(c).to_pylist() for c in ("path", "file", "block", "offset", "length")], strict=True):
            ids = np.frombuffer(read_range(path, offset, length), "<u2")
            at = np.flatnonzero(ids == separator)
            head, tail = (int(at[0]), len(ids) - int(at[-1]) - 1) if len(at) else (len(ids), len(ids))
            starts = (at[:-1] + 1).astype(np.int32)
            lengths = (np.diff(at) - 1).astype(np.int32)
            parts = max(1, -(-len(starts) // PART))
            edges = np.minimum(np.arange(parts + 1) * PART, len(starts))
            summary = lambda x: pa.array([x, *[None] * (parts - 1)], pa.int64())  # noqa: E731,B023
            yield pa.RecordBatch.from_arrays([pa.array([file] * parts), pa.array([block] * parts, pa.int64()), *map(summary, (len(ids), len(at), head, tail)), pa.array(edges[:-1] + 1, pa.int64()), _lists(starts, edges), _lists(lengths, edges)], schema=SCAN)


def scan_separators(blocks: DataFrame, separator: int = 49407) -> DataFrame:
    """file, nth, start, n_tokens, ended: every document of the ranges of :func:`block_table` (start and n_tokens in ids; separators are not counted)."""
    kinds = "file string, block long, n long, n_sep long, head long, tail long, ordinal long, starts array<int>, lengths array<int>"
    s = materialise(map_arrow(blocks, partial(_scan, separator=separator), kinds), "scan")
    before = W.partitionBy("file").orderBy("block").rowsBetween(W.unboundedPreceding, -1)
    # prefix scan over a row a block: separators and ids of earlier blocks, and where the last of these separators was
    p = s.filter("n is not null").select("file", "block", "n", "n_sep", "head", "tail")
    p = p.withColumns({"first": F.coalesce(F.sum("n_sep").over(before), F.lit(0)), "at": F.coalesce(F.sum("n").over(before), F.lit(0))})
    p = p.withColumn("open", F.coalesce(F.max(F.when(F.col("n_sep") > 0, F.col("at") + F.col("n") - F.col("tail"))).over(before), F.lit(0)))
    p = materialise(p.withColumn("last", F.col("block") == F.max("block").over(W.partitionBy("file"))), "prefix")
    place = lambda nth, start, n, ended: ["file", nth.cast("long").alias("nth"), start.cast("long").alias("start"), n.cast("long").alias("n_tokens"), F.lit(ended).alias("ended")]
    # the first document that ends in a block may have begun in an earlier one; what follows the last separator of a file has not ended
    across = p.filter("n_sep > 0").select(*place(F.col("first"), F.col("open"), F.expr("at + head - open"), True))
    rest = p.filter("last").withColumn("from", F.expr("if(n_sep > 0, at + n - tail, open)")).filter("from < at + n")
    cut = rest.select(*place(F.col("first") + F.col("n_sep"), F.col("from"), F.expr("at + n - from"), False))
    within = s.filter("size(starts) > 0").select("file", "block", "ordinal", "starts", "lengths").join(small(p.select("file", "block", "first", "at")), ["file", "block"])
    each = within.select("file", "first", "at", "ordinal", F.posexplode(F.arrays_zip("starts", "lengths")).alias("k", "d"))
    inside = each.select(*place(F.col("first") + F.col("ordinal") + F.col("k"), F.col("at") + F.col("d.starts"), F.col("d.lengths"), True))
    return inside.unionByName(across).unionByName(cut)


def token_counts(docs: DataFrame, block_ids: int = 1 << 20, **kw) -> DataFrame:
    """doc_id, n_tokens, file, place, start of every document, counted from flat files made of ``docs``; a document that the files lack is an error."""
    folder, log = write_flat(docs, **kw)
    found = scan_separators(block_table(docs.sparkSession, folder, block_ids), kw.get("separator", 49407))
    n = F.when(F.col("n_tokens").isNull(), F.raise_error(F.concat(F.lit("no separator for document "), "nth", F.lit(" of "), "file")).cast("long")).otherwise(F.col("n_tokens"))
    return log.join(found, ["file", "nth"], "left").select("doc_id", n.alias("n_tokens"), "file", F.col("nth").alias("place"), "start")
