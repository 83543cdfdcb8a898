"""Benchmark decontamination by latent semantic retrieval.

1. The terms are the words of the benchmark; their document frequencies are counted over
   the whole corpus, so a term's weight is its rarity among all documents.
2. The TF-IDF matrix A of the benchmark's passages is factored by a randomised SVD.  A'A
   times a seeded Gaussian matrix is summed by term on the cluster and stays there; the driver
   sees square matrices of ``dims`` + 8 rows only, and gets the ``dims`` leading right singular vectors
   (a short vector a term) for the search.  Terms outside the benchmark have a zero inner product
   with every passage and need no row.
3. Documents are searched by an index of rare terms: of a passage of n words a match keeps
   ``lcs_share`` * n, so it holds at least k of the passage's n - ceil(``lcs_share`` * n) + k
   rarest words.  Stretches with k of them are candidates, and stay so if a window of the
   passage's length has a cosine of ``cosine`` or more with it in the latent space.  A
   passage of which the space holds under a quarter is compared in the space of all terms.
4. Each candidate is checked on words: the longest common subsequence of passage and
   surroundings must reach ``lcs_share`` of the passage, and so must that of its answer (the
   last ``answer_words`` words).  Paraphrases that drop, swap or insert words still pass.

The benchmark is held against all rows in blocks of at most ``max_items`` passages, each
with a latent space of its own; the hits of a row in all blocks are merged, so any number of
passages is covered and what the driver and a task hold is bounded.  Edge cases: null text or
passage is empty and matches nothing; an empty table on either side gives no match; repeated
rows are judged each, whatever their doc_id; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.llm.common import by_row, discard, drop_rows, map_arrow, materialise, mix, text_of, with_rows
from pairsieve.llm.vectors import Lookup, split_words, text_batches

HITS = pa.schema([("doc_id", pa.int64()), ("n_items", pa.int64()), ("item_id", pa.int64()), ("lcs_share", pa.float64()), ("answer_share", pa.float64()), ("cosine", pa.float64())])


def term_hashes(texts: list[str]) -> list[list[int]]:
    """Hashes of the words of each text, in lower case (A-Z) and without punctuation at their ends."""
    w = split_words(pa.array(texts, pa.string()), strip=True)
    h = w.hashes()
    return [h[a:z].tolist() for a, z in zip(w.first[:-1].tolist(), w.first[1:].tolist(), strict=True)]


def lcs_length(a: list, b: list) -> int:
    """Longest common subsequence, bit-parallel: one big-integer step for each element of ``b``."""
    at: dict = {}
    for i, x in enumerate(a):
        at[x] = at.get(x, 0) | (1 << i)
    full = (1 << len(a)) - 1
    row = full
    for y in b:
        u = row & at.get(y, 0)
        row = ((row + u) | (row - u)) & full
    return len(a) - row.bit_count()


def _frequencies(it: Iterator[pa.RecordBatch], known: np.ndarray) -> Iterator[pa.RecordBatch]:
    """n documents with each known term (numbered from 1); term 0 counts all documents."""
    lookup, size = Lookup(known), len(known) + 1
    seen = np.zeros(size, np.int64)
    for b in text_batches(it):
        w = split_words(b.column("text"), strip=True)
        at = lookup.find(w.hashes()) + 1
        owner = np.repeat(np.arange(b.num_rows), np.diff(w.first))
        once = np.unique(owner[at > 0] * size + at[at > 0])
        seen += np.bincount(once % size, minlength=size)
        seen[0] += b.num_rows
    at = np.flatnonzero(seen)
    yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(seen[at])], names=["term", "n"])


def tf_idf(tokens: list[int], index: dict[int, int], idf: np.ndarray) -> tuple[np.ndarray, np.ndarray] | None:
    at = [index[w] for w in tokens if w in index]
    if not at:
        return None
    u, c = np.unique(at, return_counts=True)
    w = c * idf[u]
    norm = np.linalg.norm(w)
    return (u, w / norm) if norm else None


def gaussian(terms: np.ndarray, width: int, seed: int) -> np.ndarray:
    """Rows of a seeded Gaussian matrix, the same wherever they are made."""
    n = np.arange(width, dtype=np.uint64)[None, :] + terms.astype(np.uint64)[:, None] * np.uint64(width)
    unit = lambda salt: ((mix((n * np.uint64(2) + np.uint64(salt)) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed)) >> np.uint64(11)).astype(np.float64) + 0.5) / 2.0**53
    return np.sqrt(-2 * np.log(unit(0))) * np.cos(2 * np.pi * unit(1))


def _products(it: Iterator[pa.RecordBatch], index: dict[int, int], idf: np.ndarray, width: int, seed: int) -> Iterator[pa.RecordBatch]:
    """Shares of the rows of A'A times the Gaussian matrix, summed by term within a batch."""
    for b in text_batches(it):
        terms, rows = [], []
        for t in term_hashes(b.column("text").to_pylist()):
            row = tf_idf(t, index, idf)
            if row is not None:
                at, w = row
                terms.append(at)
                rows.append(np.outer(w, w @ gaussian(at, width, seed)))
        if terms:
            yield _summed(np.concatenate(terms), np.concatenate(rows))


def _summed(terms: np.ndarray, rows: np.ndarray) -> pa.RecordBatch:
    order = np.argsort(terms, kind="stable")
    u, first = np.unique(terms[order], return_index=True)
    total = np.add.reduceat(rows[order], first, axis=0)
    return pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.FixedSizeListArray.from_arrays(pa.array(total.ravel()), rows.shape[1]).cast(pa.list_(pa.float64()))], names=["term", "row"])


def _matrix(b: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    terms = b.column("term").to_numpy()
    return terms, b.column("row").flatten().to_numpy().reshape(len(terms), -1)


def _sum_terms(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One row a term; the rows of a term follow each other."""
    last: tuple[np.ndarray, np.ndarray] | None = None
    for b in it:
        if b.num_rows:
            terms, rows = _matrix(b)
            if last is not None:
                terms, rows = np.concatenate([last[0], terms]), np.concatenate([last[1], rows])
            end = terms == terms[-1]
            if not end.all():
                yield _summed(terms[~end], rows[~end])
            last = terms[end][:1], rows[end].sum(axis=0, keepdims=True)
    if last is not None:
        yield _summed(*last)


def _squares(it: Iterator[pa.RecordBatch], seed: int) -> Iterator[pa.RecordBatch]:
    """Shares of O'Y, Y'Y, O'O of the Gaussian matrix O and the product Y."""
    total = None
    for b in it:
        if b.num_rows:
            terms, y = _matrix(b)
            o = gaussian(terms, y.shape[1], seed)
            part = np.stack([o.T @ y, y.T @ y, o.T @ o])
            total = part if total is None else total + part
    if total is not None:
        yield pa.RecordBatch.from_arrays([pa.array([total.ravel().tolist()], pa.list_(pa.float64()))], names=["sums"])


def _vectors(it: Iterator[pa.RecordBatch], seed: int, shift: float, turn: np.ndarray) -> Iterator[pa.RecordBatch]:
    for b in it:
        if b.num_rows:
            terms, y = _matrix(b)
            u = ((y + shift * gaussian(terms, y.shape[1], seed)) @ turn).astype(np.float32)
            yield pa.RecordBatch.from_arrays([pa.array(terms), pa.array([x.tobytes() for x in u], pa.binary())], names=["term", "vector"])


def singular_vectors(passages: DataFrame, index: dict[int, int], idf: np.ndarray, k: int, seed: int) -> np.ndarray:
    """The ``k`` leading right singular vectors of the passages' TF-IDF matrix, a row a term (Nystroem form: one pass over the rows)."""
    width = k + 8
    shares = map_arrow(passages.select("text"), partial(_products, index=index, idf=idf, width=width, seed=seed), "term long, row array<double>")
    y = materialise(map_arrow(shares.repartition("term").sortWithinPartitions("term"), _sum_terms, "term long, row array<double>"), "products")
    total = np.zeros((3, width, width))
    for r in map_arrow(y, partial(_squares, seed=seed), "sums array<double>").toLocalIterator():
        total += np.array(r["sums"]).reshape(total.shape)
    oy, yy, oo = total
    shift = 1e-9 * float(np.sqrt(max(np.trace(yy), 1e-300)))
    core = oy + shift * oo
    root = np.linalg.inv(np.linalg.cholesky((core + core.T) / 2 + 1e-12 * np.trace(core) * np.eye(width)))
    gram = root @ (yy + shift * (oy + oy.T) + shift**2 * oo) @ root.T
    value, vector = np.linalg.eigh((gram + gram.T) / 2)
    top = np.argsort(value)[::-1][:k]
    top = top[value[top] > 1e-12 * value[top[0]]]
    turn = root.T @ vector[:, top] / np.sqrt(value[top])
    out = np.zeros((len(index) + 1, len(top)), np.float32)
    for r in map_arrow(y, partial(_vectors, seed=seed, shift=shift, turn=turn), "term long, vector binary").toLocalIterator():  # a row for each benchmark term
        out[r["term"]] = np.frombuffer(r["vector"], np.float32)
    discard(y)
    return out


class LatentSpace:
    """Terms, weights, term vectors, the passages in the space they span, and the index of their rare terms."""

    def __init__(self, index: dict[int, int], idf: np.ndarray, basis: np.ndarray, items: list[tuple[int, list[int]]], lcs_share: float, least: int = 3):
        self.index, self.idf, self.items = index, idf, items
        self.vectors = (basis * idf[:, None]).astype(np.float32)  # row 0: words outside the benchmark
        self.codes = [np.array([index[w] for w in x], np.int64) for _, x in items]
        folded = np.array([self.vectors[c].sum(axis=0) for c in self.codes], np.float32).reshape(len(items), basis.shape[1])
        norm = np.linalg.norm(folded, axis=1)
        self.unit = folded / np.maximum(norm, 1e-9)[:, None]
        whole = np.array([np.linalg.norm(np.unique(c, return_counts=True)[1] * idf[np.unique(c)]) for c in self.codes])
        self.inside = norm**2 >= 0.25 * whole**2
        self.own = [np.unique(c) for c in self.codes]
        self.least = [-(-int(1000 * lcs_share) * len(c) // 1000) for c in self.codes]
        # postings of the rare words, by length class of the passages
        self.need = np.array([min(least, x) for x in self.least], np.int64)
        by: dict[int, list[tuple[int, int]]] = {}
        for k, c in enumerate(self.codes):
            rare = c[np.lexsort((c, -idf[c]))][: len(c) - self.least[k] + int(self.need[k])]
            by.setdefault(max(5, (len(c) - 1).bit_length()), []).extend((int(t), k) for t in np.unique(rare))
        self.classes = []
        for size, pairs in sorted(by.items()):
            post = np.array(sorted(pairs), np.int64)
            first = np.searchsorted(post[:, 0], np.arange(len(index) + 2))
            self.classes.append((-(-4 * 2**size // 3) + 2, first, post[:, 1]))

    def candidates(self, known: np.ndarray, first: np.ndarray) -> list[tuple[int, int, int, int]]:
        """(document, passage, first word, word after the last) of stretches with enough of a passage's rare words.

        ``known``: terms of the words of a batch; ``first``: where documents begin, and the end.
        """
        out = []
        for width, at, posts in self.classes:
            n = at[known + 1] - at[known]
            word = np.flatnonzero(n)
            if not len(word):
                continue
            doc = np.searchsorted(first, word, side="right") - 1
            blocks = np.diff(first) // width + 2
            base = np.cumsum(blocks) - blocks
            each = n[word]
            place = np.arange(int(each.sum())) + np.repeat(at[known[word]] - (np.cumsum(each) - each), each)
            block = np.repeat(base[doc] + (word - first[doc]) // width, each)
            total = int(base[-1] + blocks[-1]) + 1
            key, count = np.unique(posts[place] * total + block, return_counts=True)
            after = np.minimum(np.searchsorted(key, key + 1), len(key) - 1)
            both = count + np.where(key[after] == key + 1, count[after], 0)
            # a stretch of two blocks; one whose second block alone has as many is found with the next
            for k, b in zip(*np.divmod(key[both >= self.need[key // total]], total), strict=True):
                d = int(np.searchsorted(base, b, side="right")) - 1
                lo = int(first[d] + (b - base[d]) * width)
                out.append((d, int(k), lo, min(lo + 2 * width, int(first[d + 1]))))
        return out

    def enough(self, k: int, codes: np.ndarray) -> bool:
        """Whether some stretch of ``codes`` that step 4 looks at has as many of the passage's words as a match needs."""
        own, n = self.own[k], len(self.codes[k])
        upto = np.append(0, np.cumsum(own[np.minimum(np.searchsorted(own, codes), len(own) - 1)] == codes))
        width = stretch(n)
        return int((upto[width:] - upto[:-width]).max() if len(codes) > width else upto[-1]) >= self.least[k]

    def cosine(self, k: int, codes: np.ndarray) -> float:
        """Greatest cosine of the passage with a window of its length among ``codes``."""
        n = len(self.codes[k])
        begin = np.arange(0, max(1, len(codes) - n + 1), max(1, n // 8))
        if self.inside[k]:
            sums = np.zeros((len(codes) + 1, self.vectors.shape[1]), np.float32)
            np.cumsum(self.vectors[codes], axis=0, out=sums[1:])
            w = sums[np.minimum(begin + n, len(codes))] - sums[begin]
            return float((w @ self.unit[k] / np.maximum(np.linalg.norm(w, axis=1), 1e-6)).max())
        terms, counts = np.unique(self.codes[k], return_counts=True)
        own = counts * self.idf[terms]
        best = 0.0
        for a in begin.tolist():
            u, c = np.unique(codes[a : a + n], return_counts=True)
            w = c * self.idf[u]
            at = np.minimum(np.searchsorted(u, terms), len(u) - 1)
            both = (own * w[at])[u[at] == terms].sum()
            best = max(best, float(both / max(np.linalg.norm(own) * np.linalg.norm(w), 1e-9)))
        return best


def _latent(docs: DataFrame, benchmark: DataFrame, dims: int, seed: int, lcs_share: float) -> LatentSpace:
    passages = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.coalesce("text", F.lit("")).alias("text"))
    rows = passages.collect()  # a block
    rows.sort(key=lambda r: (r["item_id"] is None, r["item_id"], r["text"]))
    items = [(r["item_id"], x) for r, x in zip(rows, term_hashes([r["text"] for r in rows]), strict=True) if x]
    index = {w: i for i, w in enumerate(sorted({w for _, x in items for w in x}), 1)}
    counted = map_arrow(text_of(docs).select("text"), partial(_frequencies, known=np.array(sorted(index), np.uint64)), "term long, n long").groupBy("term").agg(F.sum("n").alias("n"))
    df = np.zeros(len(index) + 1)
    for r in counted.toLocalIterator():  # a row for each benchmark term
        df[r["term"]] = r["n"]
    idf = np.log((df[0] + 1) / (df + 1)) + 0.1
    idf[0] = 0.0
    k = min(dims, len(items), len(index))
    basis = singular_vectors(passages, index, idf, k, seed) if k else np.zeros((len(index) + 1, 1), np.float32)
    return LatentSpace(index, idf, basis, items if k else [], lcs_share)


def _search(it: Iterator[pa.RecordBatch], space: LatentSpace, cosine: float, lcs_share: float, answer_words: int, every: bool) -> Iterator[pa.RecordBatch]:
    lookup = Lookup(np.array(sorted(space.index), np.uint64))
    for b in text_batches(it, 512):
        w = split_words(b.column("text"), strip=True)
        h = w.hashes()
        known = lookup.find(h) + 1  # terms are numbered in the order of their hashes
        best: dict[int, dict[int, tuple[float, float, float]]] = {}
        for d, c, lo, hi in space.candidates(known, w.first) if space.items and len(h) else []:
            item, want = space.items[c]
            mine = best.setdefault(d, {})
            if mine.get(c, (0.0,))[0] >= 1.0:
                continue
            part = slice(max(int(w.first[d]), lo - len(want)), min(int(w.first[d + 1]), hi + len(want)))
            if not space.enough(c, known[part]):
                continue
            cos = space.cosine(c, known[lo:hi])
            if cos < cosine:
                continue
            near = h[part].tolist()
            share = tightest(want, near)
            if share >= lcs_share:
                told = tightest(want[-answer_words:], near)
                if told >= lcs_share and share > mine.get(c, (0.0,))[0]:
                    mine[c] = (share, told, cos)
        out = []
        for k, doc in enumerate(b.column("doc_id").to_pylist()):
            mine = best.get(k)
            if mine:
                c = max(mine, key=lambda c: (mine[c][0], -c))  # noqa: B023
                out.append((doc, len(mine), space.items[c][0], *mine[c]))
            elif every:
                out.append((doc, 0, None, 0.0, 0.0, 0.0))
        yield pa.RecordBatch.from_arrays([pa.array([r[j] for r in out], f.type) for j, f in enumerate(HITS)], schema=HITS)


def stretch(n: int) -> int:
    """Words among which a passage of ``n`` is looked for."""
    return max(n + 2, -(-4 * n // 3))


def tightest(want: list[int], near: list[int]) -> float:
    """Greatest share of ``want`` that is a subsequence of a stretch of ``near`` a third longer at most."""
    n = len(want)
    width = stretch(n)
    step = max(1, width - n)
    most = 0
    for lo in range(0, max(1, len(near) - n + 1), step):
        most = max(most, lcs_length(want, near[lo : lo + width]))
        if most == n:
            break
    return most / n


def blocks_of(benchmark: DataFrame, max_items: int) -> list[DataFrame]:
    """item_id, text of blocks of at most ``max_items`` rows; one (maybe empty) block at least."""
    rows = materialise(benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text", F.monotonically_increasing_id().alias("row")), "passages")
    part = F.shiftright("row", 33)
    base, at = [], 0
    for r in rows.groupBy(part.alias("part")).agg(F.count("*").alias("n")).orderBy("part").collect():  # a row for each partition
        base += [F.lit(r["part"]), F.lit(at)]
        at += r["n"]
    if at <= max_items:
        return [rows.select("item_id", "text")]
    number = F.create_map(*base)[part].cast("long") + F.col("row").bitwiseAND(F.lit(2**33 - 1))
    block = F.floor(number / F.lit(max_items))
    return [rows.filter(block == k).select("item_id", "text") for k in range(-(-at // max_items))]


def contamination(docs: DataFrame, benchmark: DataFrame, every: bool = True, dims: int = 64, seed: int = 7, cosine: float = 0.35, lcs_share: float = 0.6, answer_words: int = 8, max_items: int = 20_000) -> DataFrame:
    """doc_id, n_items, item_id, lcs_share, answer_share, cosine: the best passage of each document.

    With ``every`` all documents are returned (n_items 0: clean), else the contaminated ones.
    """
    schema = "doc_id long, n_items long, item_id long, lcs_share double, answer_share double, cosine double"
    rule = {"cosine": cosine, "lcs_share": lcs_share, "answer_words": answer_words}
    blocks = blocks_of(benchmark, max_items)
    if len(blocks) == 1:
        return map_arrow(text_of(docs), partial(_search, space=_latent(docs, blocks[0], dims, seed, lcs_share), every=every, **rule), schema)
    rows = materialise(text_of(docs).withColumn("row", F.monotonically_increasing_id()), "rows")
    hits = None
    for block in blocks:
        fn = partial(_search, space=_latent(rows, block, dims, seed, lcs_share), every=False, **rule)
        found = materialise(map_arrow(rows.select(F.col("row").alias("doc_id"), "text"), fn, schema), "hits")
        hits = found if hits is None else hits.unionByName(found)
    best = F.min(F.struct((-F.col("lcs_share")).alias("lcs"), F.col("item_id").isNull().alias("none"), "item_id", "answer_share", "cosine")).alias("b")
    merged = hits.groupBy(F.col("doc_id").alias("row")).agg(F.sum("n_items").alias("n_items"), best)
    zero = lambda c: F.coalesce(c, F.lit(0.0))
    values = [F.coalesce("n_items", F.lit(0)).alias("n_items"), F.col("b.item_id").alias("item_id"), zero(-F.col("b.lcs")).alias("lcs_share"), zero(F.col("b.answer_share")).alias("answer_share"), zero(F.col("b.cosine")).alias("cosine")]
    return rows.select("row", "doc_id").join(merged, "row", "left" if every else "inner").select("doc_id", *values)


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, **kw) -> DataFrame:
    """``docs`` without the rows that hold a passage of ``benchmark``; all columns."""
    rows = with_rows(docs)
    return drop_rows(rows, lambda: contamination(by_row(rows), benchmark, every=False, **kw))
