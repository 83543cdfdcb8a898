"""Cut-offs to labels, cut-off search, negative sampling, split, criteria, measures."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from pairsieve.spec import BELOW, CutoffPreset


def passes(feature: str, cutoff: float) -> Column:
    """Strictly on the good side; a missing value fails."""
    c = F.col(feature)
    return F.coalesce(c < cutoff if feature in BELOW else c > cutoff, F.lit(False))


def apply_cutoffs(df: DataFrame, preset: CutoffPreset) -> DataFrame:
    """``label`` and ``failed_mask`` (bit i: the preset's i-th feature failed); blank cut-offs are not applied."""
    mask = F.lit(0)
    for i, (f, c) in enumerate(preset.cutoffs.items()):
        if c is not None and f in df.columns:
            mask = mask + F.when(passes(f, c), 0).otherwise(1 << i)
    return df.withColumn("failed_mask", mask).withColumn("label", (F.col("failed_mask") == 0).cast("int"))


def retention(df: DataFrame, *by: str) -> DataFrame:
    return df.groupBy(*by).agg(F.count("*").alias("pairs"), F.sum("label").alias("kept"), F.round(F.avg("label"), 6).alias("share"))


def histogram(df: DataFrame, feature: str, lo: float, hi: float, bins: int) -> DataFrame:
    at = F.least(F.greatest(F.floor((F.col(feature) - lo) / (hi - lo) * bins), F.lit(0)), F.lit(bins - 1)).cast("int")
    return df.filter(F.col(feature).isNotNull()).groupBy(at.alias("bin")).agg(F.count("*").alias("n"))


def valley_cutoff(df: DataFrame, feature: str, lo: float, hi: float, bins: int = 64) -> float | None:
    """Centre of the lowest bin between the two highest modes; None if the valley is shallow."""
    n = [0] * bins
    for r in histogram(df, feature, lo, hi, bins).collect():  # at most ``bins`` rows
        n[r["bin"]] = r["n"]
    smooth = [sum(n[max(0, i - 2) : i + 3]) / len(n[max(0, i - 2) : i + 3]) for i in range(bins)]
    peaks = sorted((i for i in range(bins) if smooth[i] > 0 and smooth[i] >= max(smooth[max(0, i - 1) : i + 2])), key=lambda i: -smooth[i])
    for second in peaks[1:]:
        a, b = sorted((peaks[0], second))
        if b - a >= 4:
            low = min(range(a, b + 1), key=lambda i: smooth[i])
            return lo + (low + 0.5) * (hi - lo) / bins if smooth[second] - smooth[low] >= 0.2 * smooth[second] else None
    return None


def balance_cutoffs(df: DataFrame, features: list[str], keep: float, rounds: int = 12) -> dict[str, float]:
    """Cut-offs at one common quantile of all features, found by bisection, whose joint keep rate is about ``keep``."""
    lo, hi = 0.0, 1.0
    best: dict[str, float] = {}
    for _ in range(rounds):
        q = (lo + hi) / 2
        row = df.agg(*[F.percentile_approx(f, 1 - q if f in BELOW else q, 2000).alias(f) for f in features]).first()
        best = {f: float(row[f]) for f in features}
        ok = F.lit(True)
        for f, c in best.items():  # quantiles are values of the data, so they pass themselves
            ok = ok & (F.col(f) <= c if f in BELOW else F.col(f) >= c)
        rate = df.agg(F.avg(ok.cast("double"))).first()[0] or 0.0
        lo, hi = (q, hi) if rate > keep else (lo, q)
    return best


PRIME = 2654435761


def portable_hash(key: Column, seed: int) -> Column:
    """Integer hash that any SQL engine computes alike."""
    return ((key % 2147483647) * PRIME + seed) % 4294967296


def stratified_quota(df: DataFrame, n: int, stratum: str = "failed_mask") -> DataFrame:
    """stratum, size, quota: ``n`` dealt in proportion, the largest remainders rounded up."""
    sizes = df.filter("label = 0").groupBy(stratum).agg(F.count("*").alias("size"))
    one = W.partitionBy(F.lit(1))  # a row a stratum
    t = sizes.withColumn("exact", F.lit(n) * F.col("size") / F.sum("size").over(one)).withColumn("base", F.floor("exact"))
    t = t.withColumn("extra", F.lit(n) - F.sum("base").over(one)).withColumn("rk", F.row_number().over(one.orderBy(F.desc(F.round(F.col("exact") - F.col("base"), 9)), stratum)))
    return t.select(stratum, "size", F.least(F.col("size"), F.col("base") + F.when(F.col("rk") <= F.col("extra"), 1).otherwise(0)).cast("long").alias("quota"))


def stratified_negatives(df: DataFrame, n: int, stratum: str = "failed_mask", seed: int = 1) -> DataFrame:
    """Exactly the quota of each stratum, by the portable hash of pair_id.

    The hash splits a stratum into 1,024 slices; whole slices are taken by counts and only
    the boundary slice is ranked, so no stratum is sorted in one task.
    """
    quota = stratified_quota(df, n, stratum).filter("quota > 0")
    neg = df.filter("label = 0").withColumn("h", portable_hash(F.col("pair_id"), seed)).withColumn("slice", F.expr("h div 4194304"))
    counts = neg.groupBy(stratum, "slice").agg(F.count("*").alias("c"))
    upto = counts.withColumn("before", F.sum("c").over(W.partitionBy(stratum).orderBy("slice")) - F.col("c")).join(F.broadcast(quota.select(stratum, "quota")), stratum)
    need = upto.filter("before < quota").select(stratum, "slice", F.least("c", F.col("quota") - F.col("before")).alias("take"), "c")
    picked = neg.join(need, [stratum, "slice"])
    whole = picked.filter("take = c")
    edge = picked.filter("take < c").withColumn("rk", F.row_number().over(W.partitionBy(stratum, "slice").orderBy("h", "pair_id"))).filter("rk <= take").drop("rk")
    return whole.unionByName(edge).drop("h", "slice", "take", "c")


def in_train(key: Column = None, share: int = 70, seed: int = 7) -> Column:
    return F.expr(f"(((pair_id % 2147483647) * {PRIME} + {seed}) % 4294967296) div 65536 % 100 < {share}")


def scenario(seed_rows: DataFrame, crawl_rows: DataFrame, number: int, ratio: float) -> DataFrame:
    """Training rows of scenario 1 (seed, all), 2 (crawled, negatives sampled) or 3 (both, negatives sampled)."""
    if number == 1:
        return seed_rows
    rows = crawl_rows if number == 2 else seed_rows.unionByName(crawl_rows)
    n = round(ratio * rows.filter("label = 1").count())
    return rows.filter("label = 1").unionByName(stratified_negatives(rows, n))


def information_criteria(df: DataFrame, p: str = "p", label: str = "label", k: int = 10, form: str = "rss") -> DataFrame:
    """One row: n, rss, aic, bic; ``form``: rss (residual sum) or loglik."""
    q = F.least(F.greatest(F.col(p), F.lit(1e-15)), F.lit(1 - 1e-15))
    ll = F.sum(F.col(label) * F.log(q) + (1 - F.col(label)) * F.log(1 - q))
    t = df.agg(F.count("*").alias("n"), F.sum(F.pow(F.col(label) - F.col(p), 2)).alias("rss"), ll.alias("ll"))
    if form == "rss":
        aic, bic = 2 * F.lit(float(k)) - 2 * F.log("rss"), F.col("n") * F.log(F.col("rss") / F.col("n")) + k * F.log("n")
    else:
        aic, bic = 2 * F.lit(float(k)) - 2 * F.col("ll"), k * F.log("n") - 2 * F.col("ll")
    return t.select("n", F.round("rss", 4).alias("rss"), F.round(aic, 4).alias("aic"), F.round(bic, 2).alias("bic"))


def criteria_from(k: int, n: int, rss: float) -> tuple[float, float]:
    return 2 * k - 2 * math.log(rss), n * math.log(rss / n) + k * math.log(n)


def accuracy(df: DataFrame, p: str = "p", label: str = "label") -> DataFrame:
    return df.agg(F.count("*").alias("n"), F.round(F.avg(((F.col(p) >= 0.5).cast("int") == F.col(label)).cast("int")), 6).alias("accuracy"))


def granularity(df: DataFrame, score: str) -> DataFrame:
    return df.agg(F.count("*").alias("n"), F.count_distinct(F.round(score, 6)).alias("distinct_scores"))


def _scored(df: DataFrame, score: str, truth: str, by: tuple[str, ...]) -> DataFrame:
    """pos, neg at each distinct score, and neg_below, pos_above, neg_above of the scores beyond it.

    Scores are cut into 1,024 bins of their value by range; bins are summed by a window over bins, and scores
    within a bin by a window over the bin, so no task gets all distinct scores.
    """
    at = df.groupBy(*by, score).agg(F.sum(truth).alias("pos"), F.sum(1 - F.col(truth)).alias("neg"))
    ends = df.agg(F.min(score).alias("lo"), F.max(score).alias("hi")).first()
    lo, width = float(ends["lo"] or 0.0), float((ends["hi"] or 0.0) - (ends["lo"] or 0.0)) or 1.0
    at = at.withColumn("bin", F.least(F.floor((F.col(score) - lo) / width * 1024), F.lit(1023)))
    bins = at.groupBy(*by, "bin").agg(F.sum("pos").alias("p"), F.sum("neg").alias("n"))
    w = W.partitionBy(*by) if by else W.partitionBy(F.lit(1))  # at most 1,024 rows a group
    sums = bins.select(*by, "bin", (F.sum("n").over(w.orderBy("bin")) - F.col("n")).alias("n_below"), (F.sum("p").over(w.orderBy(F.desc("bin"))) - F.col("p")).alias("p_above"), (F.sum("n").over(w.orderBy(F.desc("bin"))) - F.col("n")).alias("n_above"))
    inside = W.partitionBy(*by, "bin")
    up, down = inside.orderBy(score), inside.orderBy(F.desc(score))
    each = at.join(F.broadcast(sums), [*by, "bin"])
    return each.withColumns({"neg_below": F.col("n_below") + F.sum("neg").over(up) - F.col("neg"), "pos_above": F.col("p_above") + F.sum("pos").over(down), "neg_above": F.col("n_above") + F.sum("neg").over(down)})


def auc(df: DataFrame, score: str, truth: str, *by: str) -> DataFrame:
    """Area under the curve by counts at each distinct score (ties count half); no global rank."""
    at = _scored(df, score, truth, by).withColumn("won", F.col("pos") * (F.col("neg_below") + F.col("neg") / 2))
    return at.groupBy(*by).agg(F.round(F.sum("won") / (F.sum("pos") * F.sum("neg")), 6).alias("auc"))


def average_precision(df: DataFrame, score: str, truth: str, *by: str) -> DataFrame:
    """Mean, over the true rows, of the precision among the rows of their score or a higher one."""
    at = _scored(df, score, truth, by).withColumn("part", F.col("pos") * F.col("pos_above") / (F.col("pos_above") + F.col("neg_above")))
    return at.groupBy(*by).agg(F.round(F.sum("part") / F.sum("pos"), 6).alias("average_precision"))
