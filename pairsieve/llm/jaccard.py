"""Exact Jaccard join of documents in a metric space, by Voronoi regions of pivots.

The Jaccard distance of shingle sets is a metric.  Documents whose sets are equal are
one point, named by a 64-bit hash of the set; all work below is on points.

* *Neighbourhoods.*  Points without a common shingle are at distance 1, where no pivot tells
  them apart.  So a point is first listed under each shingle of its leading part, in an
  order that puts frequent shingles last.  Two points within the radius share a shingle
  of their leading parts (of n shingles, the n - ceil(0.8 n) + 1 first).  Any fixed
  order gives the same links; a good one gives small neighbourhoods.  Shingles which a task
  finds twice or more are counted over the corpus and those at ``heavy`` or above go last.
* *Pivots and regions.*  The point of a neighbourhood with the fewest rare shingles (the
  source of a family of copies has none) is its pivot.  The region of a pivot is the union
  of its neighbourhoods, so a family that shares a hundred leading shingles is one region,
  not a hundred, and a point between families is replicated to the region of each.
* *Voronoi cells.*  In a region, pivots are measured against all points.  A point is native
  to the cell of its nearest pivot and replicated to each cell whose pivot is at most two
  radii further off; by the triangle inequality any two points within the radius of each
  other then meet in a cell.  Within a cell, a gap of more than the radius between
  successive distances from the pivot cuts it in two.  Measured pivots leave, points within the radius of
  a pivot are one component, and cells with more than one component are split again.
* *Size.*  Regions of at most ``leaf`` points and ``leaf_items`` shingles recurse inside a
  task on arrays; larger ones are first split by the same rule as Spark joins, pivot by
  pivot, doubling the pivots each round, until they are small.

No step emits all pairs of a group: a region gives the links of a spanning forest, and
components are found once, over all of them (two different sets with the same 64-bit
hash, or two different shingles of one pair with the same hash, are taken as equal;
for 10^9 documents the odds of one such case among sets are about 3 %).

Edge cases: null or blank text is an empty set, linked with nothing; fewer than five
words make one shingle; repeated rows and equal texts share a component; null doc_id is
allowed (component_id is the least non-null one); an empty table gives an empty result;
further columns of the input are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from pairsieve.llm.common import ROW, batches, by_row, discard, drop_rows, map_arrow, materialise, record_batch, settle, small, text_of, window_hashes, with_rows
from pairsieve.llm.components import components
from pairsieve.llm.vectors import Lookup, split_words, text_batches

SETS = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("point", pa.int64()), ("shingle", pa.int64()), ("cnt", pa.int64())])
MEMBERS = pa.schema([("region", pa.int64()), ("salt", pa.int32()), ("point", pa.int64()), ("n", pa.int32()), ("rare", pa.int32()), ("early", pa.bool_())])
#: Hashes that a task holds while it looks for repeated ones, and points that it remembers.
CHUNK = 1_000_000
#: Heavy shingles that one table may hold (8 MB); beyond it the most frequent are kept, which costs time, not links.
MAX_HEAVY = 1_000_000
#: Tasks among which a heavy region is dealt.
SALTS = 64


def shingle_sets(texts: pa.Array, width: int = 5) -> list[np.ndarray]:
    """Of each text the sorted distinct hashes of its ``width``-word shingles; of the whole sequence if it is shorter."""
    w = split_words(texts)
    h = w.hashes()
    grams = window_hashes(h, width)
    out = []
    for a, z in zip(w.first[:-1].tolist(), w.first[1:].tolist(), strict=True):
        if z - a >= width:
            g = np.sort(grams[a : z - width + 1])
            keep = np.ones(len(g), bool)
            np.not_equal(g[1:], g[:-1], out=keep[1:])
            out.append(g[keep])
        elif z > a:
            out.append(np.array([xxhash.xxh3_64_intdigest(h[a:z].tobytes(), seed=z - a)], np.uint64))
        else:
            out.append(np.empty(0, np.uint64))
    return out


def point_of(s: np.ndarray) -> int:
    return xxhash.xxh3_64_intdigest(s.tobytes()) - 2**63 if len(s) else 0


def prefix_size(n: int, pct: int) -> int:
    """Shingles of a set of n of which one must be shared by any set within the radius."""
    return n - -(-n * pct // 100) + 1


def _read(it: Iterator[pa.RecordBatch], width: int) -> Iterator[pa.RecordBatch]:
    """Rows of documents (shingle null) and of shingles that a chunk of documents holds repeatedly (doc_id null)."""
    held: list[np.ndarray] = []
    size, seen = 0, set()

    def frequent() -> pa.RecordBatch:
        u, c = np.unique(np.concatenate(held), return_counts=True) if held else (np.empty(0, np.uint64), np.empty(0, np.int64))
        u, c = u[c > 1].view(np.int64), c[c > 1]
        null = pa.nulls(len(u), pa.int64())
        return record_batch(SETS, null, null, null, pa.array(u), pa.array(c, pa.int64()))

    for b in text_batches(it):
        sets = shingle_sets(b.column("text"), width)
        points = [point_of(s) for s in sets]
        for s, p in zip(sets, points, strict=True):
            if p not in seen:
                seen.add(p)
                held.append(s)
                size += len(s)
        null = pa.nulls(b.num_rows, pa.int64())
        yield record_batch(SETS, b.column("doc_id"), [len(s) for s in sets], points, null, null)
        if size > CHUNK:
            yield frequent()
            held, size, seen = [], 0, set()
    yield frequent()


def _members(it: Iterator[pa.RecordBatch], width: int, pct: int, heavy: np.ndarray) -> Iterator[pa.RecordBatch]:
    """A row for each region of each point; copies that follow in the same task are left out."""
    seen: set[int] = set()
    late_ones = Lookup(heavy)
    for b in text_batches(it):
        sets, points = [], []
        for s in shingle_sets(b.column("text"), width):
            p = point_of(s)
            if len(s) and p not in seen:
                sets.append(s)
                points.append(p)
                if len(seen) < CHUNK:
                    seen.add(p)
        if not sets:
            continue
        n = np.array([len(s) for s in sets])
        k = np.array([prefix_size(x, pct) for x in n.tolist()])
        begin = np.cumsum(n) - n
        flat, owner = np.concatenate(sets), np.repeat(np.arange(len(n)), n)
        late = late_ones.find(flat) >= 0
        rare = n - np.add.reduceat(late.astype(np.int64), begin)
        order = np.argsort(owner * 2 + late, kind="stable")  # heavy ones last, else by hash
        pos = np.arange(len(flat)) - begin[owner]
        take = np.flatnonzero(pos < k[owner])
        at = order[take]
        who = owner[take]
        point = np.array(points, np.int64)[who]
        salt = np.where(late[at], point % SALTS, -1)
        cols = (flat[at].view(np.int64), salt, point, n[who], rare[who], pos[take] < n[who] - -(-2 * pct * n[who] // (100 + pct)) + 1)
        yield record_batch(MEMBERS, *[pa.array(c.astype(f.type.to_pandas_dtype())) for c, f in zip(cols, MEMBERS, strict=True)])


def _sets(it: Iterator[pa.RecordBatch], width: int) -> Iterator[pa.RecordBatch]:
    seen: set[int] = set()
    for b in text_batches(it):
        points, sets = [], []
        for s in shingle_sets(b.column("text"), width):
            p = point_of(s)
            if p not in seen:
                if len(seen) < CHUNK:
                    seen.add(p)
                points.append(p)
                sets.append(s.tobytes())
        yield pa.RecordBatch.from_arrays([pa.array(points, pa.int64()), pa.array(sets, pa.binary())], names=["point", "items"])


def _begins(n: np.ndarray) -> np.ndarray:
    return np.cumsum(n) - n


class Region:
    """The points of a region in memory: pivots, cells and links on dense arrays."""

    def __init__(self, sets: list[np.ndarray], labels: list[int], pct: int):
        self.pct, self.radius = pct, (100 - pct) / 100
        self.n = np.array([len(s) for s in sets], np.int64)
        self.begin = _begins(self.n)
        words, self.flat = np.unique(np.concatenate(sets), return_inverse=True)
        self.mark = np.zeros(len(words), bool)
        self.parent = list(range(len(sets)))
        self.links: list[tuple[int, int]] = []
        first: dict[int, int] = {}
        for i, x in enumerate(labels):
            self.parent[i] = first.setdefault(x, i)

    def root(self, i: int) -> int:
        while self.parent[i] != i:
            self.parent[i] = self.parent[self.parent[i]]
            i = self.parent[i]
        return i

    def roots(self, some: np.ndarray) -> np.ndarray:
        return np.array([self.root(i) for i in some.tolist()], np.int64)

    def distances(self, pivot: int, others: np.ndarray) -> np.ndarray:
        """Exact distances; those within the radius become links."""
        own = self.flat[self.begin[pivot] : self.begin[pivot] + self.n[pivot]]
        self.mark[own] = True
        n = self.n[others]
        if len(others) == len(self.n):
            both = np.add.reduceat(self.mark[self.flat], self.begin, dtype=np.int64)[others]
        else:
            begin = _begins(n)
            at = np.arange(int(n.sum())) + np.repeat(self.begin[others] - begin, n)
            both = np.add.reduceat(self.mark[self.flat[at]], begin, dtype=np.int64)
        self.mark[own] = False
        total = n + self.n[pivot] - both
        for i in others[100 * both >= self.pct * total].tolist():
            a, b = self.root(pivot), self.root(i)
            if a != b:
                self.parent[b] = a
                self.links.append((pivot, i))
        return 1.0 - both / total

    def join(self, leaf: int = 24) -> list[tuple[int, int]]:
        """Links that connect all components of the region."""
        todo = [np.arange(len(self.n))]
        while todo:
            s = todo.pop()
            roots = self.roots(s)
            if (roots == roots[0]).all():
                continue
            if len(s) <= leaf:
                for k in range(len(s) - 1):
                    rest = s[k + 1 :]
                    low, high = np.minimum(self.n[rest], self.n[s[k]]), np.maximum(self.n[rest], self.n[s[k]])
                    rest = rest[100 * low >= self.pct * high]
                    rest = rest[self.roots(rest) != self.root(int(s[k]))] if len(rest) else rest
                    if len(rest):
                        self.distances(int(s[k]), rest)
                continue
            chosen = np.unique(np.linspace(0, len(s) - 1, max(2, int(len(s) ** 0.5))).astype(np.int64))
            rest = np.delete(s, chosen)
            near = np.stack([self.distances(p, s) for p in s[chosen].tolist()])
            near = np.delete(near, chosen, axis=1)
            todo += self.cells(rest, near)
        return self.links

    def cells(self, rest: np.ndarray, near: np.ndarray) -> list[np.ndarray]:
        """The points of each cell that may still be linked; all in one if cells overlap too much."""
        own, native = near.min(axis=0), near.argmin(axis=0)
        out, size = [], 0
        for c in np.unique(native).tolist():
            at = np.flatnonzero(near[c] <= own + 2 * self.radius + 1e-9)
            at = at[np.argsort(near[c, at], kind="stable")]
            gaps = np.flatnonzero(np.diff(near[c, at]) > self.radius + 1e-9) + 1
            for run in np.split(at, gaps):
                if len(run) > 1 and (native[run] == c).any():
                    out.append(rest[np.sort(run)])
                    size += len(run)
        return out if size <= 2 * len(rest) else [rest]


def _groups(it: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, pa.Table]]:
    """(region, its rows) of batches in which the rows of a region follow each other."""
    held: list[pa.RecordBatch] = []
    now = None
    for batch in it:
        if not batch.num_rows:
            continue
        ids = batch.column("region").to_numpy()
        edges = [0, *(np.flatnonzero(ids[1:] != ids[:-1]) + 1).tolist(), batch.num_rows]
        for lo, hi in zip(edges[:-1], edges[1:], strict=True):
            if held and ids[lo] != now:
                yield now, pa.Table.from_batches(held)
                held = []
            now = int(ids[lo])
            held.append(batch.slice(lo, hi - lo))
    if held:
        yield now, pa.Table.from_batches(held)


def _plausible(it: Iterator[pa.RecordBatch], pct: int) -> Iterator[pa.RecordBatch]:
    """Parts of regions: points connected by pairs whose leading parts share enough.

    Leading parts are whole here but for shingles that no other point leads with, whether or not
    these are early in any.  Of two leading parts, take the one that ends earlier in the order: what
    it shares with the other set it shares with the other leading part.  So at most the shared part of
    both and the rest of one set is common to both sets.  Shingles come as 31 bits of their
    hashes here, which can only raise what is shared.
    """
    out: list[tuple[int, int, int]] = []
    for region, t in _groups(it):
        point, n = t.column("point").to_numpy(), t.column("n").to_numpy().astype(np.int64)
        lead = t.column("lead").combine_chunks()
        k = lead.value_lengths().to_numpy().astype(np.int64)
        begin = _begins(k)
        words, flat = np.unique(lead.flatten().to_numpy(), return_inverse=True)
        mark = np.zeros(len(words), bool)
        rest = -(-n * pct // 100) - 1
        to = np.arange(len(n))  # least point of the part
        for x in range(len(n) - 1):
            own = flat[begin[x] : begin[x] + k[x]]
            mark[own] = True
            shared = np.add.reduceat(mark[flat[begin[x + 1] :]], begin[x + 1 :] - begin[x + 1], dtype=np.int64)
            mark[own] = False
            m = n[x + 1 :]
            enough = (100 * np.minimum(m, n[x]) >= pct * np.maximum(m, n[x])) & (shared + np.maximum(rest[x + 1 :], rest[x]) >= -(-pct * (m + n[x]) // (100 + pct)))
            if enough.any():
                some = np.unique(to[np.append(np.flatnonzero(enough) + x + 1, x)])
                if len(some) > 1:
                    to[np.isin(to, some)] = some[0]
        size = np.bincount(to, minlength=len(n))
        out += [(mix_pair(region, int(point[to[i]])), int(point[i]), int(n[i])) for i in np.flatnonzero(size[to] > 1).tolist()]
        if len(out) > 20_000:
            yield _rows(out)
            out = []
    yield _rows(out)


def _rows(rows: list[tuple[int, int, int]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[j] for r in rows], pa.int64()) for j in range(3)], names=["region", "point", "n"])


def mix_pair(a: int, b: int) -> int:
    """A name for a part of a region."""
    return xxhash.xxh3_64_intdigest(a.to_bytes(8, "little", signed=True) + b.to_bytes(8, "little", signed=True)) - 2**63


def _join_regions(it: Iterator[pa.RecordBatch], pct: int) -> Iterator[pa.RecordBatch]:
    """Links of whole regions."""
    a: list[int] = []
    b: list[int] = []
    for _, t in _groups(it):
        if t.num_rows < 2:
            continue
        point, label = t.column("point").to_pylist(), t.column("label").to_pylist()
        order = sorted(range(len(point)), key=lambda i: point[i])
        sets = t.column("items").to_pylist()
        for i, j in Region([np.frombuffer(sets[x], np.uint64) for x in order], [label[x] for x in order], pct).join():
            a.append(point[order[i]])
            b.append(point[order[j]])
        if len(a) > 20_000:
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])
            a, b = [], []
    yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])


def _overlap(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """both: size of the intersection of a point's set with its pivot's."""
    for b in batches(it, 2048):
        last, left, n = None, None, []
        for x, y in zip(b.column("items_p"), b.column("items"), strict=True):
            x = x.as_buffer()
            if last is None or not x.equals(last):
                last, left = x, np.frombuffer(x, np.uint64)
            right = np.frombuffer(y.as_buffer(), np.uint64)
            at = np.searchsorted(left, right)
            n.append(int((left[np.minimum(at, len(left) - 1)] == right).sum()))
        yield pa.RecordBatch.from_arrays([b.column(c) for c in ("region", "pivot", "point", "label", "n", "n_p")] + [pa.array(n, pa.int64())], names=["region", "pivot", "point", "label", "n", "n_p", "both"])


def neighbourhoods(docs: DataFrame, shingles: DataFrame, width: int, pct: int, heavy: int) -> DataFrame:
    """shingle, point, n, rare and early of the points that share a leading shingle with another one.

    Only shingles that are early in one of their points (``early``) make neighbourhoods; the others count where leading parts are compared.
    """
    often = shingles.filter("shingle is not null").groupBy("shingle").agg(F.sum("cnt").alias("c")).filter(F.col("c") >= heavy)
    last = np.array(sorted(r[0] for r in often.orderBy(F.desc("c"), "shingle").limit(MAX_HEAVY).select("shingle").collect()), np.int64).view(np.uint64)
    last.sort()
    rows = map_arrow(text_of(docs).select("text"), partial(_members, width=width, pct=pct, heavy=last), "region long, salt int, point long, n int, rare int, early boolean")
    # heavy shingles are salted: their copies meet, and none of them has one point
    by = W.partitionBy("region", "salt")
    w = by.orderBy("point")
    found = rows.withColumns({"before": F.lag("point").over(w), "after": F.lead("point").over(w), "any": F.max("early").over(by)})
    # of two sets within the radius, the smaller shares a shingle of its early part, which is that for sets of one size
    out = found.filter("(before is null or before <> point) and (salt >= 0 or before is not null or after is not null)")
    return out.select(F.col("region").alias("shingle"), "point", "n", "rare", F.expr("salt >= 0 or any").alias("early"))


def regions(near: DataFrame, pct: int) -> DataFrame:
    """region (its pivot), point, label, n, rare: the points of each pivot's neighbourhoods, without those too long or short for any other."""
    near = near.filter("early")
    pivots = near.groupBy("shingle").agg(F.min(F.struct("rare", "point")).alias("p"))
    each = near.join(pivots, "shingle").groupBy(F.col("p.point").alias("region"), "point").agg(F.first("n").alias("n"), F.first("rare").alias("rare"))
    return _comparable(each.withColumn("label", F.col("point")), pct)


def _comparable(rows: DataFrame, pct: int) -> DataFrame:
    """The points of a region whose next smaller or next larger set is near enough in size."""
    w = W.partitionBy("region").orderBy("n", "point")
    sized = rows.withColumns({"below": F.lag("n").over(w), "above": F.lead("n").over(w)})
    return sized.filter(f"100 * below >= {pct} * n or 100 * n >= {pct} * above").select("region", "point", "label", "n", "rare")


def _whole_sets(docs: DataFrame, shingles: DataFrame, points: DataFrame, width: int) -> DataFrame:
    """point, items of ``points``."""
    ids = materialise(shingles.filter("point is not null").join(points, "point", "left_semi").groupBy("point").agg(F.min("doc_id").alias("doc_id")), "involved")
    texts = text_of(docs.join(small(ids.select("doc_id").distinct()), "doc_id", "left_semi"))
    if not ids.filter("doc_id is null").isEmpty():  # a point without any doc_id cannot be looked up by it
        texts = texts.unionByName(text_of(docs.filter("doc_id is null")))
    sets = map_arrow(texts.select("text"), partial(_sets, width=width), "point long, items binary")
    return sets.join(ids.select("point"), "point", "left_semi").dropDuplicates(["point"])


def _split(state: DataFrame, sets: DataFrame, step: int, pct: int) -> tuple[DataFrame, DataFrame]:
    """(links found, cells): one round of 2^step pivots for each of the large regions of ``state``."""
    radius = (100 - pct) / 100
    part = F.pmod(F.xxhash64("point"), F.lit(2**step))
    pivots = materialise(state.groupBy("region", part.alias("part")).agg(F.min(F.struct("rare", "point", "n")).alias("p")).select("region", F.col("p.point").alias("pivot"), F.col("p.n").alias("n_p")), "pivots")
    pairs = state.join(pivots, "region").filter("point <> pivot")
    both = pairs.join(sets, "point").join(sets.select(F.col("point").alias("pivot"), F.col("items").alias("items_p")), "pivot")
    measured = map_arrow(both.select("region", "pivot", "point", "label", "n", "n_p", "items", "items_p"), _overlap, "region long, pivot long, point long, label long, n int, n_p int, both long")
    measured = materialise(measured.withColumns({"linked": F.expr(f"100 * both >= {pct} * (n + n_p - both)"), "far": F.expr("1 - both / (n + n_p - both)")}), "measured")
    links = measured.filter("linked").select(F.col("pivot").alias("a"), F.col("point").alias("b"))
    # pivots have met every point and leave; the others go to the cells they are near enough to
    left = measured.join(pivots.select("region", F.col("pivot").alias("point")), ["region", "point"], "left_anti")
    own = left.groupBy("region", "point").agg(F.min(F.struct("far", "pivot")).alias("own"), F.min(F.when(F.col("linked"), F.col("pivot"))).alias("to"))
    cells = left.join(own, ["region", "point"]).filter(f"far <= own.far + {2 * radius} + 1e-9").select("region", "pivot", "point", F.coalesce("to", "label").alias("label"), "n", "far")
    spread = cells.groupBy("region").agg((F.count("*") > 2 * F.count_distinct("point")).alias("whole"))
    w = W.partitionBy("region", "pivot").orderBy("far", "point")
    run = F.sum(F.when(F.col("far") - F.col("ahead") > radius + 1e-9, 1).otherwise(0)).over(w)
    cut = cells.join(spread.filter("not whole"), "region").withColumn("ahead", F.lag("far").over(w)).select(F.xxhash64("region", "pivot", run).alias("region"), "point", "label", "n")
    kept = cells.join(spread.filter("whole"), "region").groupBy("region", "point").agg(F.min("label").alias("label"), F.min("n").alias("n"))
    out = cut.unionByName(kept.select("region", "point", "label", "n"))
    open_ = out.groupBy("region").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).filter("lo <> hi").select("region")
    return links, _comparable(out.join(open_, "region").withColumn("rare", F.lit(0)), pct)


def _large(state: DataFrame, leaf: int, leaf_items: int) -> DataFrame:
    sizes = state.groupBy("region").agg(F.count("*").alias("points"), F.sum("n").alias("items"))
    return materialise(sizes.filter((F.col("points") > leaf) | ((F.col("items") > leaf_items) & (F.col("points") > 2))).select("region"), "large")


def _together(rows: DataFrame) -> DataFrame:
    """The rows of a region one after another in one task; bounded, as no region is large."""
    return rows.repartition("region").sortWithinPartitions("region")


def links(docs: DataFrame, shingles: DataFrame, width: int = 5, pct: int = 80, heavy: int = 24, leaf: int = 4096, leaf_items: int = 2_000_000) -> DataFrame:
    """a, b: links between points that connect every component."""
    near = materialise(neighbourhoods(docs, shingles, width, pct, heavy), "near")
    state = materialise(regions(near, pct), "regions")
    large = _large(state, leaf, leaf_items)
    leads = near.groupBy("point").agg(F.collect_list(F.expr("cast(shingle & 2147483647 as int)")).alias("lead"))
    little = state.join(large, "region", "left_anti").select("region", "point", "n").join(leads, "point").select("region", "point", "n", "lead")
    leaves = materialise(map_arrow(_together(little), partial(_plausible, pct=pct), "region long, point long, n long"), "parts")
    state = materialise(state.join(large, "region"), "regions")
    discard(near)
    sets = _whole_sets(docs, shingles, leaves.select("point").unionByName(state.select("point")).distinct(), width)
    leaves = leaves.select("region", "point", F.col("point").alias("label"))
    found: DataFrame | None = None
    step = 0
    done = state.isEmpty()
    if not done:
        sets = materialise(sets, "sets")
    while not done:
        some, cells = _split(state, sets, step, pct)
        found = some if found is None else found.unionByName(some)
        state = materialise(cells, "cells")
        large = _large(state, leaf, leaf_items)
        leaves = leaves.unionByName(state.join(large, "region", "left_anti").select("region", "point", "label"))
        state = materialise(state.join(large, "region"), "cells")
        step += 1
        done = state.isEmpty()
    rows = _together(leaves.join(sets, "point").select("region", "point", "label", "items"))
    inside = map_arrow(rows, partial(_join_regions, pct=pct), "a long, b long")
    return materialise(inside if found is None else inside.unionByName(found), "links")


def jaccard_components(docs: DataFrame, width: int = 5, pct: int = 80, **kw) -> DataFrame:
    """doc_id, n_shingles, component_id of every row of ``docs``; 100 * |A and B| >= ``pct`` * |A or B| is a link."""
    texts = text_of(docs)
    table = materialise(map_arrow(texts, partial(_read, width=width), "doc_id long, n long, point long, shingle long, cnt long"), "shingles")
    labels = components(links(docs, table, width, pct, **kw))
    rows = table.filter("point is not null")
    points = rows.filter("n > 0").groupBy("point").agg(F.min("doc_id").alias("least"), F.count("*").alias("copies"))
    named = points.join(labels.withColumnRenamed("vertex", "point"), "point", "left").withColumn("label", F.coalesce("label", "point"))
    group = named.groupBy("label").agg(F.min("least").alias("component_id"), F.sum("copies").alias("members"))
    # only groups of two documents or more need a lookup
    named = materialise(named.join(group.filter("members > 1"), "label").select("point", "component_id"), "named")
    return rows.join(named, "point", "left").select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.coalesce("component_id", "doc_id")).otherwise(F.col("doc_id")).alias("component_id"))


def keep_one(docs: DataFrame, **kw) -> DataFrame:
    """``docs`` with one row of each component, that of the least (doc_id, nulls last; row key); all columns."""
    rows = with_rows(docs)

    def gone() -> DataFrame:
        found = settle(lambda: jaccard_components(by_row(rows), **kw).select("doc_id", "component_id"), "found")
        ids = rows.select(F.col(ROW).alias("doc_id"), F.col("doc_id").alias("id"))
        first = F.min(F.struct(F.col("id").isNull().alias("none"), "id", "doc_id")).alias("first")
        kept = found.join(ids, "doc_id").groupBy("component_id").agg(first).select("first.doc_id")
        return found.select("doc_id").join(kept, "doc_id", "left_anti")

    return drop_rows(rows, gone)
