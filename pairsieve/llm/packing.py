"""Best-fit packing by exact-complement hashing of lengths.

Documents become token ids and an end id; only documents longer than a sequence are
cut, into full pieces and a shorter last one.  Packing needs nothing of a piece but its
length, so the plan is made from the count of each length (at most ``size`` of them,
whatever the corpus) on the driver:

1. For each length from the longest, its gap to a full sequence is looked up among the
   single lengths, then among the sums of two, then of three lengths that are still
   available; each combination found is consumed as often as the counts allow, which
   uses up one length at least.
2. What has no exact complement is packed best-fit decreasing: groups of equal open
   sequences are kept by free space, and a length goes to the tightest one that holds it.

A plan is a list of (lengths, times).  Each piece then gets a rank among the pieces of
its length, and a lookup of (length, rank) in the plan gives its sequence and place.
Ranks are two-level (a count of each length in each of many salted shares, then a number
inside a share), so a length shared by a third of all pieces is dealt to many tasks.

Edge cases: null text is empty (one piece, the end id); an empty table gives an empty
result; repeated rows are packed each; null doc_id is allowed.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections import defaultdict
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from pairsieve.llm.common import map_arrow, materialise, text_of
from pairsieve.llm.tokens import tokenizer, vocabulary_path
from pairsieve.llm.vectors import text_batches

SHARES = 256


def _cut(it: Iterator[pa.RecordBatch], path: str, end_id: int, size: int) -> Iterator[pa.RecordBatch]:
    tok, end = tokenizer(path), int(end_id).to_bytes(4, "little")
    step = 4 * size
    for b in text_batches(it, 512):
        doc, piece, start, length, crc = [], [], [], [], []
        for i, ids in zip(b.column("doc_id").to_pylist(), tok.encode_batch(b.column("text").to_pylist()), strict=True):
            ids += end
            for k, at in enumerate(range(0, len(ids), step)):
                part = ids[at : at + step]
                doc.append(i)
                piece.append(k)
                start.append(at // 4)
                length.append(len(part) // 4)
                crc.append(zlib.crc32(part))
        yield pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())], names=["doc_id", "piece", "start", "length", "ids_crc32"])


def token_pieces(docs: DataFrame, path: str, end_id: int = 0, size: int = 2048) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of each piece of whole texts."""
    return map_arrow(text_of(docs), partial(_cut, path=path, end_id=end_id, size=size), "doc_id long, piece int, start long, length long, ids_crc32 long")


def _times(parts: list[int], left: np.ndarray) -> int:
    return min(int(left[p]) // parts.count(p) for p in set(parts))


def _complement(length: int, left: np.ndarray, size: int, most: int) -> list[int] | None:
    """Up to ``most`` (three) available lengths that fill the gap which ``length`` leaves."""
    gap = size - length
    if gap < 1:
        return []
    if left[gap]:
        return [gap]
    if most < 2:
        return None
    have = left > 0
    a = np.arange(1, gap // 2 + 1)
    pair = np.flatnonzero(have[a] & have[gap - a] & ((2 * a != gap) | (left[a] > 1)))
    if len(pair):
        a = int(a[pair[-1]])
        return [gap - a, a]
    if most < 3:
        return None
    for c in np.flatnonzero(have[1 : gap // 3 + 1])[::-1] + 1:
        rest = gap - int(c)
        a = np.arange(int(c), rest // 2 + 1)
        twin, same = a == c, 2 * a == rest  # equal parts need as many pieces
        enough = (~twin | (left[a] > 1)) & (~same | (left[a] > 1)) & (~(twin & same) | (left[a] > 2))
        pair = np.flatnonzero(have[a] & have[rest - a] & enough)
        if len(pair):
            a = int(a[pair[-1]])
            return [rest - a, a, int(c)]
    return None


def packing_plan(counts: dict[int, int], size: int = 2048) -> list[tuple[list[int], int]]:
    """(lengths of a sequence, how many such sequences); every piece is in one of them.

    Exact triples use up short pieces that best fit may need where long ones abound, so
    plans with complements of up to three, two and one lengths are made and the one with
    the fewest sequences is taken.
    """
    return min((_plan(counts, size, most) for most in (3, 2, 1)), key=lambda p: sum(t for _, t in p))


def _plan(counts: dict[int, int], size: int, most: int) -> list[tuple[list[int], int]]:
    left = np.zeros(size + 1, np.int64)
    for n, c in counts.items():
        left[n] = c
    plan: list[tuple[list[int], int]] = []
    for n in range(size, 0, -1):
        while left[n]:
            left[n] -= 1
            more = _complement(n, left, size, most)
            left[n] += 1
            if more is None:
                break
            parts = [n, *more]
            times = _times(parts, left)
            if times < 1:  # the gap needs the piece itself once more than there are
                break
            for p in parts:
                left[p] -= times
            plan.append((parts, times))
    # best fit of the rest: free space -> groups of equal open sequences
    open_: dict[int, list[tuple[list[int], int]]] = defaultdict(list)
    spaces: list[int] = []

    def put(parts: list[int], times: int) -> None:
        free = size - sum(parts)
        if not open_[free]:
            insort(spaces, free)
        open_[free].append((parts, times))

    for n in range(size, 0, -1):
        todo = int(left[n])
        while todo:
            at = bisect_left(spaces, n)
            if at == len(spaces):
                per = size // n  # new sequences, as full of this length as they get
                if todo >= per:
                    put([n] * per, todo // per)
                if todo % per:
                    put([n] * (todo % per), 1)
                break
            free = spaces[at]
            parts, times = open_[free].pop()
            if not open_[free]:
                spaces.pop(at)
            per = min(free // n, todo)
            used = min(times, todo // per)
            put(parts + [n] * per, used)
            if times > used:
                if not open_[free]:
                    insort(spaces, free)
                open_[free].append((parts, times - used))
            todo -= per * used
    return plan + [g for f in spaces for g in open_[f]]


def plan_table(plan: list[tuple[list[int], int]]) -> dict[str, np.ndarray]:
    """Rows by length and first rank: which ranks of a length go to which sequences, and where."""
    used: dict[int, int] = defaultdict(int)
    rows, base = [], 0
    for parts, times in plan:
        at = 0
        for p in parts:
            rows.append((p, used[p], base, at))
            used[p] += times
            at += p
        base += times
    cols = np.array(sorted(rows), np.int64).reshape(-1, 4).T
    return dict(zip(("length", "first", "base", "offset"), cols, strict=True))


def _place(it: Iterator[pa.RecordBatch], table: dict[str, np.ndarray]) -> Iterator[pa.RecordBatch]:
    scale = 2**50
    key = table["length"] * scale + table["first"] if len(table["length"]) else np.empty(0, np.int64)
    for b in it:
        length, rank = b.column("length").to_numpy(), b.column("rank").to_numpy()
        at = np.searchsorted(key, length * scale + rank, side="right") - 1
        seq, off = table["base"][at] + rank - table["first"][at], table["offset"][at]
        keep = [b.column(c) for c in ("doc_id", "piece", "start", "length", "ids_crc32")]
        yield pa.RecordBatch.from_arrays([*keep, pa.array(seq), pa.array(off)], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])


def pack(pieces: DataFrame, size: int = 2048) -> DataFrame:
    """``pieces`` (materialised: doc_id, piece, start, length, ids_crc32) with sequence_id and offset."""
    share = F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(SHARES)).cast("int")
    shared = pieces.withColumn("share", share)
    counts = materialise(shared.groupBy("length", "share").agg(F.count("*").alias("n")), "lengths")
    total = {r["length"]: r["n"] for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most ``size`` rows
    table = plan_table(packing_plan(total, size))
    base = counts.withColumn("base", F.sum("n").over(W.partitionBy("length").orderBy("share")) - F.col("n")).drop("n")
    inside = F.row_number().over(W.partitionBy("length", "share").orderBy("doc_id", "piece")) - 1
    # at most size * SHARES rows, whatever the corpus
    ranked = shared.withColumn("inside", inside).join(base, ["length", "share"]).withColumn("rank", (F.col("base") + F.col("inside")).cast("long"))
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"
    return map_arrow(ranked.select("doc_id", "piece", "start", "length", "ids_crc32", "rank"), partial(_place, table=table), schema)


def pack_documents(docs: DataFrame, vocabulary: str = "word_bpe_49k.json", end_id: int = 0, size: int = 2048) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset of every piece of ``docs``."""
    return pack(materialise(token_pieces(docs, vocabulary_path(vocabulary), end_id, size), "pieces"), size)
