"""Toxicity by a factorisation machine over hashed terms.

A text is the set of its terms (words, and their beginnings, since endings vary), each
hashed to one of 2^22 buckets.  The machine scores

    w0 + sum_i w_i + sum_{i<j} <v_i, v_j>

so two terms that are harmless apart (an insult that is also a common noun, a mention of
a group) can weigh together, which a linear model cannot express.  The pairwise sum takes
one pass over the terms.  It is fitted by AdaGrad on a bounded sample of labelled rows
(``sample`` of each class at most, by a hash of doc_id); buckets that tell the classes
apart in that sample are kept (``keep`` of them), the rest are noise.  It scores all rows.

Edge cases: null, blank or unknown text gets the machine's score of an empty set; without
labels of both classes every score is 0; repeated rows are scored alike; null doc_id is
allowed; labels of repeated doc_ids count once each.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairsieve.llm.common import map_arrow, small, text_of
from pairsieve.llm.vectors import split_words, text_batches

BUCKETS = 1 << 22


def buckets(texts: pa.Array) -> list[np.ndarray]:
    """Sorted distinct buckets of the terms of each text: its words and their first 4 and 5 bytes."""
    w = split_words(texts, strip=True)
    h = w.hashes()
    size = w.ends - w.starts
    all_ = np.concatenate([h, w.hashes(4) + np.uint64(1), w.hashes(5) + np.uint64(2)]) >> np.uint64(42)
    n = len(h)
    out = []
    for a, z in zip(w.first[:-1].tolist(), w.first[1:].tolist(), strict=True):
        b = np.concatenate([all_[a:z], all_[n + a : n + z][size[a:z] > 4], all_[2 * n + a : 2 * n + z][size[a:z] > 5]])
        out.append(np.unique(b).astype(np.int64))
    return out


@dataclass
class Machine:
    kept: np.ndarray  # buckets, sorted
    bias: float
    linear: np.ndarray
    factors: np.ndarray

    def score(self, found: np.ndarray) -> float:
        at = np.searchsorted(self.kept, found)
        at = at[self.kept[np.minimum(at, len(self.kept) - 1)] == found] if len(self.kept) else at[:0]
        v = self.factors[at]
        z = self.bias + self.linear[at].sum() + 0.5 * ((v.sum(axis=0) ** 2).sum() - (v * v).sum())
        return float(1 / (1 + np.exp(-np.clip(z, -30, 30))))


def _select(rows: list[np.ndarray], y: np.ndarray, keep: int) -> np.ndarray:
    """Buckets by the log-likelihood ratio of their documents' classes."""
    flat = np.concatenate(rows)
    label = np.repeat(y, [len(r) for r in rows])
    u, at = np.unique(flat, return_inverse=True)
    pos, all_ = np.bincount(at, weights=label, minlength=len(u)), np.bincount(at, minlength=len(u)).astype(float)
    n1, n = y.sum(), len(y)
    xlog = lambda a, e: np.where(a > 0, a * np.log(np.maximum(a, 1e-12) / np.maximum(e, 1e-12)), 0)
    g = xlog(pos, all_ * n1 / n) + xlog(all_ - pos, all_ * (n - n1) / n) + xlog(n1 - pos, (n - all_) * n1 / n) + xlog((n - all_) - (n1 - pos), (n - all_) * (n - n1) / n)
    often = np.flatnonzero((all_ >= 3) & (g > 6.0))
    return np.sort(u[often[np.argsort(-g[often], kind="stable")][:keep]])


def fit(rows: list[np.ndarray], y: np.ndarray, keep: int = 2048, rank: int = 8, epochs: int = 30, rate: float = 0.1, ridge: float = 1e-4, seed: int = 5) -> Machine:
    kept = _select(rows, y, keep)
    rng = np.random.default_rng(seed)
    w, v, w0 = np.zeros(len(kept)), rng.normal(0, 0.02, (len(kept), rank)), 0.0
    sets = []
    for r in rows:
        at = np.searchsorted(kept, r)
        sets.append(at[kept[np.minimum(at, len(kept) - 1)] == r] if len(kept) else at[:0])
    gw, gv, g0 = np.full(len(kept), 1e-3), np.full((len(kept), rank), 1e-3), 1e-3
    weight = np.where(y == 1, len(y) / 2 / max(1, y.sum()), len(y) / 2 / max(1, (1 - y).sum()))
    for _ in range(epochs):
        for i in rng.permutation(len(sets)):
            s = sets[i]
            vs = v[s]
            total = vs.sum(axis=0)
            z = w0 + w[s].sum() + 0.5 * ((total**2).sum() - (vs * vs).sum())
            d = weight[i] * (1 / (1 + np.exp(-np.clip(z, -30, 30))) - y[i])
            g0 += d * d
            w0 -= rate * d / np.sqrt(g0)
            if len(s):
                dw = d + ridge * w[s]
                gw[s] += dw * dw
                w[s] -= rate * dw / np.sqrt(gw[s])
                dv = d * (total - vs) + ridge * vs
                gv[s] += dv * dv
                v[s] -= rate * dv / np.sqrt(gv[s])
    return Machine(kept, w0, w, v)


def _hash(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in text_batches(it):
        yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("toxic"), pa.array(buckets(b.column("text")), pa.list_(pa.int64()))], names=["doc_id", "toxic", "terms"])


def train(docs: DataFrame, labels: DataFrame, learnable: Column, sample: int = 2500, **kw) -> Machine | None:
    """Machine of the labelled rows for which ``learnable`` (of doc_id) holds."""
    known = labels.filter(learnable & F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    counts = {r["toxic"]: r["n"] for r in known.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    if len(counts) < 2:
        return None
    h = F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000))
    share = F.when(F.col("toxic") == 1, int(min(1.0, sample / counts[1]) * 1e6)).otherwise(int(min(1.0, sample / counts[0]) * 1e6))
    chosen = small(known.filter(h < share))
    drawn = text_of(docs.filter(F.col("doc_id").isNotNull())).join(chosen, "doc_id").select("doc_id", "text", "toxic")
    got = map_arrow(drawn, _hash, "doc_id long, toxic int, terms array<long>").limit(4 * sample).collect()
    got.sort(key=lambda r: (r["doc_id"], r["terms"]))
    y = np.array([r["toxic"] for r in got], float)
    return fit([np.array(r["terms"], np.int64) for r in got], y, **kw) if 0 < y.sum() < len(y) else None


def _score(it: Iterator[pa.RecordBatch], machine: Machine | None) -> Iterator[pa.RecordBatch]:
    for b in text_batches(it):
        scores = [machine.score(x) for x in buckets(b.column("text"))] if machine is not None else [0.0] * b.num_rows
        yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(scores, pa.float64())], names=["doc_id", "score"])


def score(docs: DataFrame, machine: Machine | None) -> DataFrame:
    return map_arrow(text_of(docs), partial(_score, machine=machine), "doc_id long, score double")


def judge(docs: DataFrame, labels: DataFrame, held_out: Column, threshold: float = 0.7) -> DataFrame:
    """doc_id, held_out, score, predicted of every row; labels of ``held_out`` rows are not learned."""
    out = score(docs, train(docs, labels, ~held_out))
    return out.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
