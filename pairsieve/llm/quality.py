"""Quality rules with adaptive thresholds from mergeable quantile sketches.

Two kinds of rule judge a document.  Fixed base rules: fewer than ``min_words``
words, or more than ``max_repeat_pct`` percent of its words inside 5-word windows
that occur twice or more in it.  Adaptive rules: five ratios are compared with
upper fences that are read from a quantile sketch of the document's own
(language, source) group, so no ratio has one cut-off for all of the corpus.

The sketch is a log-linear histogram of the ratio in per mille: values below 16
have a bin each, larger ones 8 bins a power of two, hence a relative error under
1/8.  A histogram merges by adding counts, so partial sketches combine in any order
and the result does not depend on partitioning; its size is bounded (at most
``MAX_BINS`` bins a ratio and group).  Only documents that pass the base rules enter a
sketch.  The fence of a ratio is

    max(q75 + spread * (q75 - q25), foot of the widest valley above q75)

of the group's sketch.  A valley is an octave or more of the sketch (8 bins) without a bin
that holds a thousandth of the group; what lies beyond it stands apart.  Without a valley
no document stands apart and there is no fence, so homogeneous groups and even tails stay, at
any size of the corpus.  Up to a quarter of a group may be junk.  Groups with fewer than
``min_group`` documents use the sketch of their language, languages with fewer that of the
whole corpus.

Edge cases: null text counts as no words (base_failed, not kept); null lang or
source form groups of their own; an empty table gives an empty result; repeated rows
are judged each by itself; further columns of the input are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from pairsieve.llm.common import by_row, drop_rows, map_arrow, materialise, record_batch, small, text_of, window_hashes, with_rows
from pairsieve.llm.vectors import split_words, text_batches

SYMBOLS = "#*$%&|<>"
BLANKS = " \t\n\x0b\x0c\r"
STATS = pa.schema(
    [("doc_id", pa.int64()), ("n_words", pa.int64()), ("word_chars", pa.int64()), ("n_symbols", pa.int64()), ("n_dup_lines", pa.int64()), ("n_repeat_words", pa.int64()), ("n_lines", pa.int64()), ("n_marks", pa.int64()), ("n_upper", pa.int64())]
)
#: ratio -> (numerator, denominator); per mille, floor.
RATIOS = {
    "symbol": ("n_symbols", "word_chars"),
    "repeat": ("n_repeat_words", "n_words"),
    "dup_line": ("n_dup_lines", "n_lines"),
    "mark": ("n_marks", "word_chars"),
    "upper": ("n_upper", "word_chars"),
}
MAX_BINS = 128
#: Bins of the sketch over which a value doubles.
OCTAVE = 8


def repeated_words(grams: np.ndarray, width: int = 5) -> int:
    """Words that lie in a window found twice or more, given the hash of each window of ``width`` words."""
    if len(grams) < 2:
        return 0
    g = np.sort(grams)
    if (g[1:] != g[:-1]).all():
        return 0
    order = np.argsort(grams, kind="stable")
    same = grams[order[1:]] == grams[order[:-1]]
    twice = np.zeros(len(grams), bool)
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    edge = np.zeros(len(grams) + width, np.int64)
    at = np.flatnonzero(twice)
    np.add.at(edge, at, 1)
    np.add.at(edge, at + width, -1)
    return int((np.cumsum(edge)[: len(grams) + width - 1] > 0).sum())


def line_stats(text: str) -> tuple[int, int]:
    """Lines with a word, and how many of them equal an earlier one."""
    lines = [x for x in text.split("\n") if x.strip(BLANKS)]
    return len(lines), len(lines) - len(set(lines))


def _per_text(mask: np.ndarray, texts: np.ndarray) -> np.ndarray:
    """How often ``mask`` holds in each text."""
    upto = np.zeros(len(mask) + 1, np.int64)
    np.cumsum(mask, out=upto[1:])
    return upto[texts[1:]] - upto[texts[:-1]]


def _table(chars: str) -> np.ndarray:
    t = np.zeros(256, bool)
    t[list(chars.encode())] = True
    return t


_SYMBOL, _MARK, _UPPER, _BLANK = _table(SYMBOLS), _table("!?"), _table("ABCDEFGHIJKLMNOPQRSTUVWXYZ"), _table(BLANKS)


def batch_stats(texts: pa.Array) -> list[np.ndarray]:
    """Columns of STATS but doc_id for a batch of texts."""
    w = split_words(texts, lower=False)
    raw = w.raw
    grams = window_hashes(w.hashes(), 5)
    repeat = [repeated_words(grams[a : z - 4]) if z - a > 5 else 0 for a, z in zip(w.first[:-1].tolist(), w.first[1:].tolist(), strict=True)]
    lines = np.array([line_stats(t) for t in texts.to_pylist()], np.int64).reshape(len(texts), 2)
    chars = _per_text(((raw & 0xC0) != 0x80) & ~_BLANK[raw], w.texts)
    # upper-case letters of the Latin-1 range are two bytes: C3, then 80 to 9E but for 97 (a sign)
    wide = np.zeros(len(raw), bool)
    if len(raw):
        wide[1:] = (raw[:-1] == 0xC3) & (raw[1:] >= 0x80) & (raw[1:] <= 0x9E) & (raw[1:] != 0x97)
    return [np.diff(w.first), chars, _per_text(_SYMBOL[raw], w.texts), lines[:, 1], np.array(repeat, np.int64), lines[:, 0], _per_text(_MARK[raw], w.texts), _per_text(_UPPER[raw] | wide, w.texts)]


def _stats(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in text_batches(it):
        yield record_batch(STATS, b.column("doc_id"), *[pa.array(c.astype(np.int64)) for c in batch_stats(b.column("text"))])


def quality_stats(docs: DataFrame, *carry: str) -> DataFrame:
    """Counts per document, one map over whole texts; ``carry`` columns come along."""
    if not carry:
        return map_arrow(text_of(docs), _stats, "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_lines long, n_marks long, n_upper long")

    kinds = {c: t for c, t in docs.dtypes}

    def with_carry(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in text_batches(it):
            s = next(_stats(iter([b.select(["doc_id", "text"])])))
            names = [n for n in b.schema.names if n.startswith("carry_")]
            yield pa.RecordBatch.from_arrays([*s.columns, *[b.column(n) for n in names]], names=[*s.schema.names, *names])

    source = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), *[F.col(c).alias(f"carry_{c}") for c in carry])
    counts = ", ".join(f"{f.name} long" for f in STATS)
    return map_arrow(source, with_carry, counts + "".join(f", `carry_{c}` {kinds[c]}" for c in carry))


def base_failed(min_words: int = 10, max_repeat_pct: int = 20) -> Column:
    return (F.col("n_words") < min_words) | (100 * F.col("n_repeat_words") > max_repeat_pct * F.col("n_words"))


def per_mille(name: str) -> Column:
    num, den = RATIOS[name]
    return F.when(F.col(den) > 0, F.expr(f"1000 * {num} div {den}")).otherwise(F.lit(0)).cast("long")


def to_bin(value: Column) -> Column:
    """Bin number of a per-mille value: itself below 16, then 8 bins a power of two."""
    e = F.length(F.conv(value.cast("string"), 10, 2)) - 4
    return F.when(value < 16, value).otherwise(F.lit(16) + 8 * (e - 1) + (F.floor(value / F.pow(F.lit(2.0), e)) - 8)).cast("int")


def bin_low(b: Column) -> Column:
    """Least value of a bin."""
    e = F.floor((b - 16) / 8) + 1
    return F.when(b < 16, b).otherwise((8 + (b - 16) % 8) * F.pow(F.lit(2.0), e)).cast("long")


def sketches(stats: DataFrame, keys: list[str]) -> DataFrame:
    """keys, ratio, bin, n: the histogram sketches; partial ones are merged by adding n."""
    long = stats.select(*keys, F.explode(F.array(*[F.struct(F.lit(r).alias("ratio"), to_bin(per_mille(r)).alias("bin")) for r in RATIOS])).alias("x"))
    return long.groupBy(*keys, "x.ratio", "x.bin").agg(F.count("*").alias("n"))


def measures(sketch: DataFrame, keys: list[str], spread: int = 3) -> DataFrame:
    """keys, ratio, total and fence of each sketch; a quantile is the least value of the bin that holds the rank."""
    w = W.partitionBy(*keys, "ratio")
    cum = sketch.withColumn("upto", F.sum("n").over(w.orderBy("bin").rowsBetween(W.unboundedPreceding, 0))).withColumns({"total": F.sum("n").over(w), "low": bin_low(F.col("bin"))})
    at = lambda q, c="low": F.min(F.when(100 * F.col("upto") >= q * F.col("total"), F.col(c)))
    first = cum.withColumn("b75", at(75, "bin").over(w))
    # the bins from the third quartile on that hold enough, each with the next one
    held = F.when((F.col("bin") == F.col("b75")) | (F.col("bin") > F.col("b75")) & (1000 * F.col("n") >= F.col("total")), F.col("bin"))
    wide = first.withColumn("held", held).withColumn("width", F.min("held").over(w.orderBy("bin").rowsBetween(1, W.unboundedFollowing)) - F.col("held"))
    valley = F.max(F.when(F.col("width") >= OCTAVE, F.struct("width", "held")))
    found = wide.groupBy(*keys, "ratio").agg(F.max("total").alias("total"), at(25).alias("q25"), at(75).alias("q75"), valley.alias("valley"))
    foot = bin_low(F.col("valley.held") + 1) - 1
    return found.select(*keys, "ratio", "total", F.when(F.col("valley").isNotNull(), F.greatest(F.col("q75") + spread * (F.col("q75") - F.col("q25")), foot)).alias("fence"))


def fences(sketch: DataFrame, keys: list[str], min_group: int = 20, spread: int = 3) -> DataFrame:
    """One row a group with an upper fence for each ratio (per mille); the first of ``keys`` is the language."""
    both = measures(sketch, keys, spread)
    for level, by in (("lang", keys[:1]), ("every", [])):  # small tables: five rows a language, five rows
        merged = measures(sketch.groupBy(*by, "ratio", "bin").agg(F.sum("n").alias("n")), by, spread)
        both = both.join(F.broadcast(merged.select(*by, "ratio", *[F.col(c).alias(f"{level}_{c}") for c in ("total", "fence")])), [*by, "ratio"])
    fence = F.when(F.col("total") >= min_group, F.col("fence")).when(F.col("lang_total") >= min_group, F.col("lang_fence")).otherwise(F.col("every_fence"))
    return both.withColumn("fence", fence).groupBy(*keys).agg(*[F.max(F.when(F.col("ratio") == r, F.col("fence"))).alias(f"fence_{r}") for r in RATIOS])


def within() -> Column:
    ok = F.lit(True)
    for r in RATIOS:
        ok = ok & F.coalesce(per_mille(r) <= F.col(f"fence_{r}"), F.lit(True))
    return ok


def judge(docs: DataFrame, min_group: int = 20, spread: int = 3, min_words: int = 10, max_repeat_pct: int = 20) -> DataFrame:
    """doc_id, the counts, ``base_failed`` and ``kept`` of every row of ``docs``."""
    stats = materialise(quality_stats(docs, "lang", "source"), "quality_stats")
    keys = ["g_lang", "g_source"]
    stats = stats.withColumns({"g_lang": F.coalesce(F.col("carry_lang").cast("string"), F.lit("\x00")), "g_source": F.coalesce(F.col("carry_source").cast("string"), F.lit("\x00"))})
    # a row a group of language and source: broadcast if few, else shuffled
    bounds = materialise(fences(sketches(stats.filter(~base_failed(min_words, max_repeat_pct)), keys), keys, min_group, spread), "fences")
    judged = stats.join(small(bounds, 200_000), keys, "left").withColumn("base_failed", base_failed(min_words, max_repeat_pct))
    return judged.select(*STATS.names, "base_failed", (~F.col("base_failed") & within()).alias("kept"))


def keep_good(docs: DataFrame, **kw) -> DataFrame:
    """``docs`` without the rows that :func:`judge` rejects; all their columns."""
    rows = with_rows(docs)
    return drop_rows(rows, lambda: judge(by_row(rows), **kw).filter(~F.col("kept")))
