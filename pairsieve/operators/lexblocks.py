"""Lexical EM inside tasks: target words are dealt to blocks, and one task has all pairs of the words of a block.

The expected counts of a target word need only the pairs that hold it, and the sums of the source words, which are
few numbers.  So a pair goes once to each block that one of its target words is in, as word numbers, many pairs in a
row; no table of all word pairs of all sentence pairs is written or shuffled.  64-bit hashes stand for words until
they are numbered (see ``jaccard.py`` for the odds of a collision).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from contextlib import contextmanager
from functools import partial, reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.llm.common import map_arrow, relieve
from pairsieve.operators.storage import dropped, written

#: Cells (a target word with a source word of its pair) of a block, and those that a task has at hand at once.
CELLS, CHUNK = 8_000_000, 2_000_000
#: Pairs of a packed row at most, and their words.
ROWS, WORDS = 20_000, 400_000
#: Copies of a pair (one a block) that are shuffled in one pass over scored pairs.
COPIES = 3.5

PACKED = "block long, kind int, k binary, ne binary, e binary, nf binary, f binary, x binary"
CODED = "n int, " + PACKED.split(", ", 2)[2]


class Words:
    """Numbers of words by their hashes; the most frequent come first, so that most numbers are small."""

    def __init__(self, words: pa.Array, hashes: np.ndarray, weight: np.ndarray):
        order = np.lexsort((hashes, -weight))
        self.words, self.weight, h = words.take(pa.array(order)), weight[order], hashes[order]
        self.at = np.argsort(h).astype(np.int32)
        self.sorted = h[self.at]

    def __len__(self) -> int:
        return len(self.weight)

    def bare(self) -> Words:
        """Without the words themselves, for tasks that only number them."""
        out = object.__new__(Words)
        out.words, out.weight, out.at, out.sorted = None, self.weight[:0], self.at, self.sorted
        return out

    def find(self, h: np.ndarray) -> np.ndarray:
        """Numbers of the hashes, -1 for other words."""
        if not len(self.sorted):
            return np.full(len(h), -1, np.int64)
        at = np.minimum(np.searchsorted(self.sorted, h), len(self.sorted) - 1)
        return np.where(self.sorted[at] == h, self.at[at], -1).astype(np.int64)


def planes(a: np.ndarray, kind: str = "<u4") -> bytes:
    """The numbers with their first bytes together, then their second ones and so on: small numbers compress well."""
    a = np.ascontiguousarray(a.astype(kind))
    return a.view(np.uint8).reshape(len(a), a.itemsize).T.tobytes()


def unplaned(b: bytes, kind: str = "<u4", out: type = np.int64) -> np.ndarray:
    size = np.dtype(kind).itemsize
    return np.frombuffer(b, np.uint8).reshape(size, -1).T.copy().view(kind).ravel().astype(out, copy=False)


def _first(n: np.ndarray) -> np.ndarray:
    return np.cumsum(n) - n


def _spread(first: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Places first, first + 1, ... of each list of ``n``."""
    return np.repeat(first - _first(n), n) + np.arange(int(n.sum()))


def _lists(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Values of a column of lists, and the number of each row's."""
    off = col.offsets.to_numpy().astype(np.int64)
    return col.flatten().to_numpy(zero_copy_only=False), np.diff(off)


def _slices(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """Slices of at most ROWS pairs and about WORDS words (a longer pair stands alone)."""
    ends = np.cumsum(_lists(b.column("eh"))[1] + _lists(b.column("fh"))[1])
    at = 0
    while at < b.num_rows:
        to = min(at + ROWS, max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + WORDS, side="right"))), b.num_rows)
        yield b.slice(at, to - at)
        at = to


def _code(it: Iterator[pa.RecordBatch], e_words: Words, f_words: Words, types: bool) -> Iterator[pa.RecordBatch]:
    """Pairs as numbers.  ``types``: each different known word once, target words with their counts; else words in their order, with the places of target words."""
    for whole in it:
        for b in _slices(whole):
            k, m = b.column("pair_id").to_numpy(), b.num_rows
            (eh, ne), (fh, nf) = _lists(b.column("eh")), _lists(b.column("fh"))
            e, f, n = e_words.find(eh), f_words.find(fh), nf
            if types:
                e, ne, _ = _types(np.repeat(np.arange(m), ne), e, m)
                f, nf, x = _types(np.repeat(np.arange(m), nf), f, m)
            else:
                x = np.arange(len(f)) - np.repeat(_first(nf), nf)
            yield pa.RecordBatch.from_arrays([pa.array([m], pa.int32()), *[pa.array([v], pa.binary()) for v in (planes(k, "<i8") + planes(n), planes(ne), planes(e), planes(nf), planes(f), planes(x))]], names=["n", "k", "ne", "e", "nf", "f", "x"])


def _types(row: np.ndarray, number: np.ndarray, m: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Different known numbers of each row, how many, and how often each occurs."""
    some = number >= 0
    code, count = np.unique((row[some] << 32) | number[some], return_counts=True)
    return code & 0xFFFFFFFF, np.bincount(code >> 32, minlength=m), count


def _deal(it: Iterator[pa.RecordBatch], kind: int, block_of: np.ndarray, keys: np.ndarray, only: frozenset[int], with_x: bool) -> Iterator[pa.RecordBatch]:
    """Each pair for each of the blocks (of ``only``) that one of its target words is in."""
    for r in _rows(it):
        k = unplaned(r["k"][: 8 * r["n"]], "<i8")
        ne, e, nf, f, x = (unplaned(r[c]) for c in ("ne", "e", "nf", "f", "x"))
        row, first = np.repeat(np.arange(len(k)), nf), _first(ne)
        of = block_of[f]
        for block in np.unique(of).tolist():
            if block not in only:
                continue
            mine = np.flatnonzero((of == block) & (ne[row] > 0))
            if not len(mine):
                continue
            rows, count = np.unique(row[mine], return_counts=True)
            words = e[_spread(first[rows], ne[rows])]
            cols = (planes(k[rows], "<i8"), planes(ne[rows]), planes(words), planes(count), planes(f[mine]), planes(x[mine]) if with_x else b"")
            yield pa.RecordBatch.from_arrays([pa.array([keys[block]], pa.int64()), pa.array([kind], pa.int32()), *[pa.array([v], pa.binary()) for v in cols]], names=["block", "kind", "k", "ne", "e", "nf", "f", "x"])


class Block:
    """Pairs of a block as flat arrays, their target words in order of their numbers."""

    def __init__(self, packed: list[dict]):
        whole = lambda c, *kinds: np.concatenate([unplaned(p.pop(c), *kinds) for p in packed]) if packed else np.empty(0, np.int64)
        # the source words are most of a block
        self.e = whole("e", "<u4", np.int32)
        self.k, self.ne, nf, f, x = whole("k", "<i8"), whole("ne"), whole("nf"), whole("f"), whole("x")
        self.first = _first(self.ne)
        order = np.argsort(f, kind="stable")
        self.row, self.f = np.repeat(np.arange(len(self.k)), nf)[order], f[order]
        self.x = x[order] if len(x) else x
        self.n = self.ne[self.row]

    def chunks(self, dense: int) -> Iterator[tuple[int, int]]:
        """Runs of target words (first and last place); one with ``dense`` cells or more is a run of its own."""
        if not len(self.f):
            return
        new = np.flatnonzero(np.append(True, self.f[1:] != self.f[:-1]))
        ends = np.append(new[1:], len(self.f))
        size = np.add.reduceat(self.n, new)
        at, cells = None, 0
        for a, z, c in zip(new.tolist(), ends.tolist(), size.tolist(), strict=True):
            if at is not None and (c >= dense or cells + c > CHUNK):
                yield at, a
                at, cells = None, 0
            if c >= dense:
                yield a, z
                continue
            at, cells = (a if at is None else at), cells + c
        if at is not None:
            yield at, len(self.f)

    def cells(self, a: int, z: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Source word and occurrence (from 0) of each cell of the occurrences a to z, and where those begin."""
        n = self.n[a:z]
        return self.e[_spread(self.first[self.row[a:z]], n)], np.repeat(np.arange(z - a), n), _first(n)

    def parts(self, a: int, z: int) -> Iterator[tuple[int, int]]:
        ends = np.cumsum(self.n[a:z])
        at = 0
        while at < z - a:
            to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + CHUNK, side="right")))
            yield a + at, a + to
            at = to


def _dense(block: Block, a: int, z: int, sums: list[np.ndarray], v: int) -> np.ndarray:
    """Expected counts of one target word with all source words after a round more than ``sums``."""
    c = np.zeros(v)
    for p, q in block.parts(a, z):
        e, occ, _ = block.cells(p, q)
        c += np.bincount(e, (1.0 / block.n[p:q])[occ], v)
    for total in sums:
        t, c = c / total, np.zeros(v)
        for p, q in block.parts(a, z):
            e, occ, begin = block.cells(p, q)
            w = t[e]
            c += np.bincount(e, w / np.add.reduceat(w, begin)[occ], v)
    return c


def _sparse(block: Block, a: int, z: int, sums: list[np.ndarray], v: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, tuple]:
    """Keys (target word times ``v`` plus source word) and counts of a run of target words, the key of each cell, and the cells."""
    e, occ, begin = block.cells(a, z)
    key = block.f[a:z][occ] * v + e
    order = np.argsort(key)
    ordered = key[order]
    new = np.append(True, ordered[1:] != ordered[:-1])
    of = np.empty(len(key), np.int64)
    of[order] = np.cumsum(new) - 1
    keys = ordered[new]
    c = np.bincount(of, (1.0 / block.n[a:z])[occ], len(keys))
    source = keys % v
    for total in sums:
        w = (c / total[source])[of]
        c = np.bincount(of, w / np.add.reduceat(w, begin)[occ], len(keys))
    return keys, c, of, (occ, begin)


def counts(block: Block, sums: list[np.ndarray], v: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Keys in order, and expected counts after a round more than ``sums`` (sums of counts of each source word, a round each)."""
    dense = max(20_000, v // 4)
    for a, z in block.chunks(dense):
        if int(block.n[a:z].sum()) >= dense and block.f[a] == block.f[z - 1]:
            c = _dense(block, a, z, sums, v)
            some = np.flatnonzero(c)
            yield block.f[a] * v + some, c[some]
        else:
            yield _sparse(block, a, z, sums, v)[:2]


def _rows(it: Iterator[pa.RecordBatch]) -> Iterator[dict]:
    """Packed rows one at a time, as each is large."""
    for b in it:
        for i in range(b.num_rows):
            yield {c: b.column(c)[i].as_py() for c in b.schema.names}


def _read(it: Iterator[pa.RecordBatch]) -> Block:
    return Block(list(_rows(it)))


def _sum(it: Iterator[pa.RecordBatch], sums: list[np.ndarray], v: int) -> Iterator[pa.RecordBatch]:
    """e, c: sums of the counts of source words in these blocks."""
    out = np.zeros(v)
    for keys, c in counts(_read(it), sums, v):
        out += np.bincount(keys % v, c, v)
    some = np.flatnonzero(out)
    yield pa.RecordBatch.from_arrays([pa.array(some, pa.int64()), pa.array(out[some])], names=["e", "c"])


def _table(it: Iterator[pa.RecordBatch], sums: list[np.ndarray], e_words: pa.Array, f_words: pa.Array) -> Iterator[pa.RecordBatch]:
    v = len(e_words)
    for keys, c in counts(_read(it), sums[:-1], v):
        for at in range(0, len(keys), 200_000):
            f, e = np.divmod(keys[at : at + 200_000], v)
            yield pa.RecordBatch.from_arrays([e_words.take(pa.array(e)), f_words.take(pa.array(f)), pa.array(c[at : at + 200_000] / sums[-1][e])], names=["e", "f", "t"])


def _links(it: Iterator[pa.RecordBatch], total: np.ndarray) -> Iterator[pa.RecordBatch]:
    """pair_id, i, j: of each target word the source word that it is most likely of after a round, the first of equals."""
    block, v = _read(it), len(total)
    dense = max(20_000, v // 4)
    level = lambda t: np.floor(t * 1e8 + 0.5)
    for a, z in block.chunks(dense):
        if int(block.n[a:z].sum()) >= dense and block.f[a] == block.f[z - 1]:
            t = level(_dense(block, a, z, [], v) / total)
            runs = ((p, q, t[e], occ, begin) for p, q in block.parts(a, z) for e, occ, begin in [block.cells(p, q)])
        else:
            keys, c, of, (occ, begin) = _sparse(block, a, z, [], v)
            runs = iter([(a, z, level(c / total[keys % v])[of], occ, begin)])
        for p, q, t, occ, begin in runs:
            best = np.flatnonzero(t == np.maximum.reduceat(t, begin)[occ])
            first = best[np.append(True, occ[best][1:] != occ[best][:-1])]
            yield pa.RecordBatch.from_arrays([pa.array(block.k[block.row[p:q]]), pa.array(first - begin, pa.int64()), pa.array(block.x[p:q])], names=["pair_id", "i", "j"])


def _gain(it: Iterator[pa.RecordBatch], sums: list[np.ndarray], v: int, floor: float) -> Iterator[pa.RecordBatch]:
    """pair_id, gain: by how much the costs of the target words of a scored pair that are in the block are below the floor's."""
    learnt: list[dict] = []
    keys = t = None
    for r in _rows(it):  # pairs to learn from come first
        if r["kind"] == 0:
            learnt.append(r)
            continue
        if keys is None:
            keys, t = _columns(learnt, sums, v)
        yield _gains(Block([r]), keys, t, v, floor)


def _columns(learnt: list[dict], sums: list[np.ndarray], v: int) -> tuple[np.ndarray, np.ndarray]:
    keys, t = [np.empty(0, np.int64)], [np.empty(0)]
    block = Block(learnt)
    learnt.clear()
    for k, c in counts(block, sums[:-1], v):
        keys.append(k)
        t.append(c / sums[-1][k % v])
    return np.concatenate(keys), np.concatenate(t)


def _gains(block: Block, keys: np.ndarray, t: np.ndarray, v: int, floor: float) -> pa.RecordBatch:
    gain = np.zeros(len(block.k))
    row = np.zeros(v)
    for a, z in block.chunks(20_000):
        dense = block.f[a] == block.f[z - 1]
        for p, q in block.parts(a, z):
            e, occ, begin = block.cells(p, q)
            if dense:
                lo, hi = np.searchsorted(keys, (block.f[a] * v, (block.f[a] + 1) * v))
                row[keys[lo:hi] % v] = t[lo:hi]
                found = row[e]
                row[keys[lo:hi] % v] = 0.0
            else:
                key = block.f[p:q][occ] * v + e
                at = np.minimum(np.searchsorted(keys, key), max(0, len(keys) - 1))
                found = np.where(keys[at] == key, t[at], 0.0) if len(keys) else np.zeros(len(key))
            best = np.maximum(np.maximum.reduceat(found, begin), floor)
            gain += np.bincount(block.row[p:q], block.x[p:q] * (np.log(floor) - np.log(best)), len(gain))
    return pa.RecordBatch.from_arrays([pa.array(block.k), pa.array(gain)], names=["pair_id", "gain"])


def _sizes(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """pair_id, n: target words of each pair."""
    for b in it:
        for m, k in zip(b.column("n").to_pylist(), b.column("k").to_pylist(), strict=True):
            yield pa.RecordBatch.from_arrays([pa.array(unplaned(k[: 8 * m], "<i8")), pa.array(unplaned(k[8 * m :]))], names=["pair_id", "n"])


class Lexicon:
    """Words and pairs of the text to learn from, and their blocks."""

    def __init__(self, df: DataFrame, tokens: Callable[[Column], Column], length: int):
        self.spark, self.tokens, self.length = df.sparkSession, tokens, length
        text = written(self._tokens(df), "words")
        self.e = self._words(text.select(F.explode("es").alias("w"), (F.size("fs") / F.size("es")).alias("c")))
        self.f = self._words(text.select(F.explode("fs").alias("w"), F.size("es").cast("double").alias("c")))
        #: Sums of the counts of source words, of each round so far: that of the first needs no counts.
        self.sums = [self.e.weight]
        self.coded = self.numbered(text, False)
        dropped(text)
        relieve(self.spark)  # what was shuffled goes too
        ends = np.cumsum(self.f.weight)
        self.block_of = ((ends - self.f.weight) // CELLS).astype(np.int64)
        used, self.block_of = np.unique(self.block_of, return_inverse=True)
        self.blocks = len(used)
        self.keys = _apart(self.spark, self.blocks)

    def _tokens(self, df: DataFrame) -> DataFrame:
        return df.select("pair_id", self.tokens(F.col("src")).alias("es"), self.tokens(F.col("tgt")).alias("fs")).filter("size(es) > 0 and size(fs) > 0")

    def _words(self, each: DataFrame) -> Words:
        t = each.select(F.substring("w", 1, self.length).alias("w"), "c").groupBy("w").agg(F.sum("c").alias("c")).select("w", F.xxhash64("w").alias("h"), "c").toArrow().combine_chunks()
        get = lambda c: t.column(c).combine_chunks()
        return Words(get("w"), get("h").to_numpy(), get("c").to_numpy())

    def numbered(self, text: DataFrame, types: bool) -> DataFrame:
        hashed = text.select("pair_id", *[F.transform(a, lambda w: F.xxhash64(F.substring(w, 1, self.length))).alias(b) for a, b in (("es", "eh"), ("fs", "fh"))])
        return written(map_arrow(hashed, partial(_code, e_words=self.e.bare(), f_words=self.f.bare(), types=types), CODED), "coded")

    def dealt(self, coded: DataFrame, kind: int, with_x: bool, only: range | None = None) -> DataFrame:
        run = partial(_deal, kind=kind, block_of=self.block_of, keys=self.keys, only=frozenset(only if only is not None else range(self.blocks)), with_x=with_x)
        return map_arrow(coded, run, PACKED)

    def gathered(self, dealt: DataFrame) -> DataFrame:
        return dealt.repartition(max(1, self.blocks), "block").sortWithinPartitions("kind")

    def learn(self, rounds: int) -> None:
        """Sums of the counts of source words up to round ``rounds``."""
        while len(self.sums) < rounds:
            each = map_arrow(self.gathered(self.dealt(self.coded, 0, False)), partial(_sum, sums=self.sums, v=len(self.e)), "e long, c double")
            got = each.groupBy("e").agg(F.sum("c").alias("c")).toArrow()
            total = np.ones(len(self.e))
            total[got.column("e").to_numpy()] = got.column("c").to_numpy()
            self.sums.append(total)
            relieve(self.spark)

    def table(self, rounds: int) -> DataFrame:
        """e, f, t(f|e)."""
        self.learn(rounds)
        return map_arrow(self.gathered(self.dealt(self.coded, 0, False)), partial(_table, sums=self.sums[:rounds], e_words=self.e.words, f_words=self.f.words), "e string, f string, t double")

    def links(self) -> DataFrame:
        """pair_id, i, j by the counts of one round."""
        return map_arrow(self.gathered(self.dealt(self.coded, 0, True)), partial(_links, total=self.sums[0]), "pair_id long, i long, j long")

    def costs(self, df: DataFrame, rounds: int, floor: float) -> DataFrame:
        """pair_id, align_cost of pairs with words on both sides: mean over target words of -log of the best link.  ``df``, if it was written, is deleted."""
        self.learn(rounds)
        coded = self.numbered(self._tokens(df), True)
        dropped(df)
        relieve(self.spark)
        passes = max(1, int(np.ceil(min(self.blocks, 14) / COPIES)))
        gains = []
        for g in range(passes):
            mine = range(g, self.blocks, passes)
            both = self.dealt(self.coded, 0, False, mine).unionByName(self.dealt(coded, 1, True, mine))
            each = map_arrow(self.gathered(both), partial(_gain, sums=self.sums[:rounds], v=len(self.e), floor=floor), "pair_id long, gain double")
            with _small_batches(self.spark):
                gains.append(written(each.groupBy("pair_id").agg(F.sum("gain").alias("gain")), "gains"))
            relieve(self.spark)
        sizes = map_arrow(coded, _sizes, "pair_id long, n long")
        rows = reduce(DataFrame.unionByName, [x.withColumn("n", F.lit(None).cast("long")) for x in gains], sizes.withColumn("gain", F.lit(0.0)))
        return rows.groupBy("pair_id").agg((F.sum("gain") / F.max("n") - float(np.log(floor))).alias("align_cost"))


@contextmanager
def _small_batches(spark: SparkSession, rows: int = 16) -> Iterator[None]:
    """Arrow batches of few rows, as packed rows are large."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, rows)
    try:
        yield
    finally:
        spark.conf.set(key, before)


def _apart(spark: SparkSession, n: int) -> np.ndarray:
    """``n`` numbers of which each is dealt to another of ``n`` partitions."""
    if n <= 1:
        return np.zeros(n, np.int64)
    got = spark.range(40 * n).groupBy(F.pmod(F.hash("id"), F.lit(n)).alias("to")).agg(F.min("id").alias("id")).collect()  # n rows
    keys = {r["to"]: r["id"] for r in got}
    spare = iter(range(40 * n, 41 * n))
    return np.array([keys[i] if i in keys else next(spare) for i in range(n)], np.int64)


def repeated(df: DataFrame) -> bool:
    """Whether two pairs have one pair_id."""
    n = df.select("pair_id").agg(F.count("*").alias("n"), F.count_distinct("pair_id").alias("d")).first()
    return n["n"] != n["d"]
