"""Language identification by error-correcting output codes.

Each language has a codeword; one binary classifier over hashed byte n-grams learns each
bit.  A text's bits are not rounded: every codeword is charged a logistic loss for each
bit, weighted by how well that bit's classifier did in training, and the codeword with
the least loss is chosen.  The score is its share of exp(-loss); a text whose two best
codewords are close is flagged as ambiguous.

Fitted on a bounded sample of labelled rows (``sample`` documents, the same number for
each language where there are so many, chosen by a hash of doc_id); applied to all.
Edge cases: null text or text without a letter is ``und`` with score 0; null languages are
not learned; with no labelled row everything is ``und``; with one language it is chosen.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import partial

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairsieve.llm.common import batches, map_arrow, text_of

DIMS = 1 << 13
LETTER = regex.compile(r"\p{L}")


def features(text: str) -> np.ndarray:
    """Square roots of the counts of hashed 1-, 2- and 3-byte grams of the lower-cased text, of unit length."""
    b = np.frombuffer(text.lower().encode("utf-8", "replace"), np.uint8).astype(np.uint32)
    x = np.zeros(DIMS, np.float32)
    codes = [b]
    if len(b) > 1:
        codes.append((b[:-1] << 8 | b[1:]) + np.uint32(1 << 24))
    if len(b) > 2:
        codes.append((b[:-2] << 16 | b[1:-1] << 8 | b[2:]) + np.uint32(1 << 25))
    h = np.concatenate(codes) * np.uint32(2654435761) >> np.uint32(19)
    x += np.bincount(h, minlength=DIMS)
    x = np.sqrt(x)
    norm = np.linalg.norm(x)
    return x / norm if norm else x


def codewords(n: int, seed: int = 11) -> np.ndarray:
    """n codewords of +1 and -1: all splits for up to 6 languages, else random ones far apart."""
    if n <= 1:
        return np.ones((n, 1))
    if n <= 6:
        splits = np.arange(1, 2 ** (n - 1))
        return np.where(splits[None, :] >> np.arange(n)[:, None] & 1, 1.0, -1.0)
    rng, best, apart = np.random.default_rng(seed), None, -1
    bits = max(15, 8 * int(np.ceil(np.log2(n))))
    for _ in range(40):
        m = rng.choice([-1.0, 1.0], size=(n, bits))
        if (np.abs(m.sum(axis=0)) == n).any():
            continue
        least = ((bits - m @ m.T) / 2 + bits * np.eye(n)).min()
        if least > apart:
            best, apart = m, least
    return best


@dataclass
class Model:
    languages: list[str]
    codes: np.ndarray
    weights: np.ndarray  # features x bits
    bias: np.ndarray
    trust: np.ndarray  # weight of each bit in decoding

    def decode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """best language, its score, score of the second best, for rows of features."""
        margin = x @ self.weights + self.bias
        loss = (np.logaddexp(0, -margin[:, None, :] * self.codes[None]) * self.trust).sum(axis=2)
        p = np.exp(loss.min(axis=1, keepdims=True) - loss)
        p /= p.sum(axis=1, keepdims=True)
        order = np.argsort(-p, axis=1, kind="stable")
        rows = np.arange(len(p))
        second = p[rows, order[:, 1]] if p.shape[1] > 1 else np.zeros(len(p))
        return order[:, 0], p[rows, order[:, 0]], second


def fit(x: np.ndarray, y: np.ndarray, languages: list[str], steps: int = 150, rate: float = 30.0, ridge: float = 1e-5) -> Model:
    codes = codewords(len(languages))
    target = codes[y]
    w, b = np.zeros((x.shape[1], codes.shape[1])), np.zeros(codes.shape[1])
    share = np.bincount(y, minlength=len(languages))[y]
    each = (1 / share / len(set(y.tolist())))[:, None]  # languages weigh alike
    for _ in range(steps):
        g = -target * each / (1 + np.exp(np.clip(target * (x @ w + b), -30, 30)))
        w -= rate * (x.T @ g + ridge * w)
        b -= rate / 10 * g.sum(axis=0)
    right = ((np.sign(x @ w + b) == target) * each).sum(axis=0)
    trust = np.clip(2 * right - 1, 0.05, 1)
    return Model(languages, codes, w.astype(np.float32), b.astype(np.float32), trust)


def _featurise(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches(it):
        xs = [features(t) for t in b.column("text").to_pylist()]
        at = [np.flatnonzero(x) for x in xs]
        yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("lang"), pa.array([a.astype(np.int32) for a in at], pa.list_(pa.int32())), pa.array([x[a] for x, a in zip(xs, at, strict=True)], pa.list_(pa.float32()))], names=["doc_id", "lang", "at", "x"])


def train(docs: DataFrame, learnable: Column, sample: int = 1600, max_languages: int = 400) -> Model | None:
    """Model of the labelled rows of ``docs`` for which ``learnable`` holds."""
    rows = docs.filter(learnable & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("doc_id", "text", "lang")
    counts = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).limit(max_languages + 1).collect()}
    if len(counts) > max_languages:
        raise ValueError(f"more than {max_languages} languages: raise max_languages and the sample")
    if not counts:
        return None
    each = max(4, sample // len(counts))
    share = F.create_map(*[v for k, n in counts.items() for v in (F.lit(k), F.lit(int(min(1.0, 1.15 * each / n) * 1e6)))])
    drawn = rows.filter(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < share[F.col("lang")])
    got = map_arrow(drawn, _featurise, "doc_id long, lang string, at array<int>, x array<float>").limit(2 * max(sample, 4 * len(counts))).collect()
    got.sort(key=lambda r: (r["lang"], r["doc_id"] or 0))
    languages = sorted({r["lang"] for r in got})
    x = np.zeros((len(got), DIMS), np.float32)
    for i, r in enumerate(got):
        x[i, r["at"]] = r["x"]
    return fit(x, np.array([languages.index(r["lang"]) for r in got]), languages) if got else None


def _predict(it: Iterator[pa.RecordBatch], model: Model | None, close: float) -> Iterator[pa.RecordBatch]:
    for b in batches(it, 128):
        texts = b.column("text").to_pylist()
        readable = [model is not None and LETTER.search(t) is not None for t in texts]
        lang, score, second = ["und"] * len(texts), np.zeros(len(texts)), np.zeros(len(texts))
        at = [i for i, ok in enumerate(readable) if ok]
        if at:
            best, p, q = model.decode(np.stack([features(texts[i]) for i in at]))
            for i, k in zip(at, best, strict=True):
                lang[i] = model.languages[k]
            score[at], second[at] = p, q
        yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(lang), pa.array(score), pa.array(np.array(readable, bool) & (score - second < close))], names=["doc_id", "lang_pred", "score", "ambiguous"])


def predict(docs: DataFrame, model: Model | None, close: float = 0.2) -> DataFrame:
    """doc_id, lang_pred, score, ambiguous of every whole text."""
    return map_arrow(text_of(docs), partial(_predict, model=model, close=close), "doc_id long, lang_pred string, score double, ambiguous boolean")


def identify(docs: DataFrame, held_out: Column) -> DataFrame:
    """Learns from rows that are not ``held_out`` (an expression of doc_id) and predicts all rows."""
    out = predict(docs, train(docs, ~held_out))
    return out.select("doc_id", held_out.alias("held_out"), "lang_pred", "score", "ambiguous")
