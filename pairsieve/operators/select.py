"""Selection of the best pairs under a budget, without a global sort."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

BINS = 1 << 16


def select_by_word_budget(df: DataFrame, budget: int, score: str, words: str = "src_words", key: str = "pair_id", lo: float = 0.0, hi: float = 1.0, limit: int = 200_000) -> DataFrame:
    """Rows in the order (score desc, key) as long as the words before a row are fewer than ``budget``.

    A histogram of the scores tells which bins are bought whole; only the bin on the
    boundary is ordered, after being cut finer while it holds more than ``limit`` rows.
    """
    whole, rest, left = [], df.filter(F.col(score).isNotNull()), budget
    for _ in range(4):
        at = F.least(F.greatest(F.floor((F.col(score) - lo) / (hi - lo) * BINS), F.lit(0)), F.lit(BINS - 1))
        binned = rest.withColumn("__bin", at)
        sums = {r["__bin"]: (r["w"] or 0, r["n"]) for r in binned.groupBy("__bin").agg(F.sum(words).alias("w"), F.count("*").alias("n")).collect()}  # at most BINS rows
        edge, size = None, 0
        for b in sorted(sums, reverse=True):
            if sums[b][0] >= left:
                edge, size = b, sums[b][1]
                break
            left -= sums[b][0]
        if edge is None:
            return _union([*whole, rest])
        whole.append(binned.filter(F.col("__bin") > edge).drop("__bin"))
        rest = binned.filter(F.col("__bin") == edge).drop("__bin")
        if size <= limit:
            break
        step = (hi - lo) / BINS
        lo, hi = lo + edge * step, lo + (edge + 1) * step
    order = W.orderBy(F.desc(score), key).rowsBetween(W.unboundedPreceding, -1)  # the boundary bin alone
    tail = rest.withColumn("__before", F.coalesce(F.sum(words).over(order), F.lit(0))).filter(F.col("__before") < left).drop("__before")
    return _union([*whole, tail])


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def select_top(df: DataFrame, n: int, score: str, key: str = "pair_id") -> DataFrame:
    return df.orderBy(F.desc(score), key).limit(n)
