"""Token-id files: each document's ids compressed alone, with one zstandard dictionary for all.

Format of a file: magic ``PSID1``, bytes of an id (2 or 4), SHA-256 of the dictionary;
one zstandard frame a document (its ids, little-endian); an index of (doc_id, offset,
frame bytes, ids), 24 bytes a document; the index's offset and count; the magic again.  A short
document is read by two small reads, without its neighbours.  The dictionary is
trained on the serialised ids of at most ``sample`` documents (those with the lowest
hashes), ``sample_bytes`` of each (a bound of the codec's training, not of the data encoded), and lies
beside the files; a reader checks its hash.

Edge cases: null text is empty (only the end id); an empty table makes no file; null
doc_id is kept (first in order); repeated rows are each written; ids over 65,535 make
the file's ids 4 bytes wide.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from functools import lru_cache, partial

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from pairsieve.llm.common import map_arrow, materialise, shared_dir, text_of
from pairsieve.llm.files import open_store, read_file, write_file
from pairsieve.llm.tokens import tokenizer, vocabulary_path
from pairsieve.llm.vectors import text_batches

MAGIC = b"PSID1"
ENTRY = np.dtype([("doc_id", "<i8"), ("offset", "<u8"), ("size", "<u4"), ("n", "<u4")])
NO_ID = -(2**63)


def serialise(ids: bytes, width: int) -> bytes:
    """``ids`` (4 bytes each) at ``width`` bytes each."""
    return ids if width == 4 else np.frombuffer(ids, "<u4").astype("<u2").tobytes()


def _encoded(it: Iterator[pa.RecordBatch], path: str, end: bytes) -> Iterator[tuple[list, list[bytes]]]:
    tok = tokenizer(path)
    for b in text_batches(it, 512):
        yield b.column("doc_id").to_pylist(), [ids + end for ids in tok.encode_batch(b.column("text").to_pylist())]


def _sample(it: Iterator[pa.RecordBatch], path: str, end: bytes, width: int, most: int) -> Iterator[pa.RecordBatch]:
    """The serialised ids of each document, or of a longer one a stretch of ``most`` bytes at a place that its content gives."""
    for _, ids in _encoded(it, path, end):
        raw = [serialise(x, width) for x in ids]
        at = [zlib.crc32(x) % (len(x) - most + 1) // width * width if len(x) > most else 0 for x in raw]
        yield pa.RecordBatch.from_arrays([pa.array([x[a : a + most] for x, a in zip(raw, at, strict=True)], pa.binary())], names=["ids"])


def train_dictionary(samples: list[bytes], size: int = 65_536) -> bytes:
    """A dictionary for ``samples``; empty if they are too few to train one."""
    try:
        return zstandard.train_dictionary(min(size, max(1024, sum(map(len, samples)) // 8)), samples).as_bytes()
    except (zstandard.ZstdError, ValueError):
        return b""


def _write(it: Iterator[pa.RecordBatch], path: str, end: bytes, width: int, folder: str, level: int) -> Iterator[pa.RecordBatch]:
    number = TaskContext.get().partitionId()
    uri = f"{folder}/ids-{number:06d}.psid"
    words = read_file(f"{folder}/dictionary")
    packer = zstandard.ZstdCompressor(level=level, dict_data=zstandard.ZstdCompressionDict(words) if words else None, write_content_size=True)
    entries: list[tuple[int, int, int, int]] = []
    source = _encoded(it, path, end)
    first = next(source, None)
    if first is None:
        return

    def fill(out) -> None:
        at = out.write(MAGIC + bytes([width]) + hashlib.sha256(words).digest())
        group = first
        while group is not None:
            for i, ids in zip(*group, strict=True):
                frame = packer.compress(serialise(ids, width))
                out.write(frame)
                entries.append((NO_ID if i is None else i, at, len(frame), len(ids) // 4))
                at += len(frame)
            group = next(source, None)
        out.write(np.array(entries, ENTRY).tobytes())
        out.write(struct.pack("<QQ", at, len(entries)) + MAGIC)

    write_file(uri, fill)
    yield pa.RecordBatch.from_arrays([pa.array([number], pa.int64()), pa.array([uri]), pa.array([sum(e[3] for e in entries)], pa.int64()), pa.array([len(entries)], pa.int64())], names=["file", "uri", "n_tokens", "n_docs"])


def write_ids(docs: DataFrame, vocabulary: str = "byte_bpe_50k.json", end_id: int = 2, sample: int = 800, sample_bytes: int = 16_384, file_bytes: int = 32 << 20, docs_per_file: int = 20_000, level: int = 3, folder: str | None = None) -> DataFrame:
    """Writes ``docs`` in ascending doc_id order; file, uri, n_tokens, n_docs of each file (file numbers ascend with doc_id).

    There are as many files as ``file_bytes`` of text and ``docs_per_file`` documents a file ask for, whichever is more.
    """
    path, folder = vocabulary_path(vocabulary), folder or f"{shared_dir(docs.sparkSession)}/ids"
    width = 2 if max(tokenizer(path).tokenizer.get_vocab_size(), end_id + 1) <= 65_536 else 4
    end = int(end_id).to_bytes(4, "little")
    texts = text_of(docs)
    low = texts.orderBy(F.xxhash64("doc_id", "text"), "doc_id", "text").limit(sample)
    drawn = map_arrow(low, partial(_sample, path=path, end=end, width=width, most=sample_bytes), "ids binary").collect()  # ``sample`` rows at most
    words = train_dictionary(sorted(bytes(r["ids"]) for r in drawn))
    write_file(f"{folder}/dictionary", lambda out: out.write(words))
    rows, size = texts.agg(F.count("*"), F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()
    n = max(1, -(-rows // docs_per_file), -(-size // file_bytes))
    ordered = texts.repartitionByRange(n, "doc_id").sortWithinPartitions("doc_id")
    fn = partial(_write, path=path, end=end, width=width, folder=folder, level=level)
    return materialise(map_arrow(ordered, fn, "file long, uri string, n_tokens long, n_docs long"), "id_files")


class IdFile:
    """A file of :func:`write_ids`, opened for reads of single documents."""

    def __init__(self, uri: str):
        self.store, self.path = open_store(uri)
        size = self.store.get_file_info(self.path).size
        self.file = self.store.open_input_file(self.path)
        tail = self._at(size - 16 - len(MAGIC), 16 + len(MAGIC))
        head = self._at(0, len(MAGIC) + 33)
        if tail[16:] != MAGIC or head[: len(MAGIC)] != MAGIC:
            raise ValueError(f"not a token-id file: {uri}")
        start, n = struct.unpack("<QQ", tail[:16])
        self.width = head[len(MAGIC)]
        self.index = np.frombuffer(self._at(start, n * ENTRY.itemsize), ENTRY)
        self.unpacker = _unpacker(uri.rpartition("/")[0], head[len(MAGIC) + 1 :])

    def _at(self, start: int, length: int) -> bytes:
        self.file.seek(start)
        return self.file.read(length)

    def ids(self, k: int) -> np.ndarray:
        """Ids of the file's ``k``-th document."""
        e = self.index[k]
        raw = self.unpacker.decompress(self._at(int(e["offset"]), int(e["size"])))
        return np.frombuffer(raw, f"<u{self.width}").astype("<u4")

    def find(self, doc_id: int) -> np.ndarray | None:
        k = int(np.searchsorted(self.index["doc_id"], doc_id))
        return self.ids(k) if k < len(self.index) and self.index["doc_id"][k] == doc_id else None


@lru_cache(maxsize=8)
def _unpacker(folder: str, digest: bytes) -> zstandard.ZstdDecompressor:
    words = read_file(f"{folder}/dictionary")
    if hashlib.sha256(words).digest() != digest:
        raise ValueError(f"the dictionary in {folder} is not the one these files were written with")
    return zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(words) if words else None)


def _read(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in it:
        for number, uri in zip(b.column("file").to_pylist(), b.column("uri").to_pylist(), strict=True):
            f = IdFile(uri)
            n = f.index["n"].astype(np.int64)
            inner = np.cumsum(n) - n
            for lo in range(0, len(n), 8192):
                part = range(lo, min(len(n), lo + 8192))
                got = [f.ids(k) for k in part]
                docs = [None if i == NO_ID else i for i in f.index["doc_id"][lo : lo + 8192].tolist()]
                cols = [pa.array(docs, pa.int64()), pa.array(inner[lo : lo + 8192]), pa.array([len(x) for x in got], pa.int64()), pa.array([zlib.crc32(x.tobytes()) for x in got], pa.int64())]
                yield pa.RecordBatch.from_arrays([pa.array([number] * len(got), pa.int64()), *cols], names=["file", "doc_id", "inner", "n_tokens", "ids_crc32"])


def read_ids(files: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document of ``files`` (from :func:`write_ids`)."""
    # a row a file: thousands for a corpus of terabytes
    starts = files.select(F.col("file"), (F.sum("n_tokens").over(W.orderBy("file")) - F.col("n_tokens")).alias("base"))
    n = max(1, min(files.count(), 10_000))
    rows = map_arrow(files.select("file", "uri").repartition(n, "file"), _read, "file long, doc_id long, inner long, n_tokens long, ids_crc32 long")
    return rows.join(starts, "file").select("doc_id", (F.col("base") + F.col("inner")).alias("start"), "n_tokens", "ids_crc32")


def id_digest(docs: DataFrame, **kw) -> DataFrame:
    """Round trip: writes ``docs``, reads the files back."""
    return read_ids(write_ids(docs, **kw))


