"""Queries of fitted models: features of all filters, scenarios, criteria, accuracy, model choice, proxy translation."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.functions import native as N
from pairsieve.functions.numerals import numeral_similarity
from pairsieve.operators import cutoffs as C
from pairsieve.operators import scorers as S
from pairsieve.operators.baseline import adequacy_fluency
from pairsieve.operators.features import alignment_feature, extract_features
from pairsieve.operators.proxy import proxy_bleu
from pairsieve.operators.select import select_by_word_budget
from pairsieve.operators.storage import written
from pairsieve.plans.basic import _digit_rows, query
from pairsieve.sources.bitext import bitext, table
from pairsieve.spec import FEATURES, PAIRS, POTENTIAL, PRESETS

#: Shares of pairs that the printed cut-offs keep (seed, crawled), and negatives a positive (scenario 2, scenario 3).
KEEP = {"A": (0.44, 0.11), "B": (0.36, 0.07)}
NEGATIVES = {"A": (2.5, 2.4), "B": (2.6, 1.9)}


#: Pairs of the documents that the proxy translation is tested on; no fit and no sample of it sees them.
HELD = "(pair_id div 100000) % 50 = 7"


_features: dict[tuple[str, str, str], DataFrame] = {}


def pair_features(s: SparkSession, d: str, pair: str) -> DataFrame:
    """:func:`all_features`, written once for an application and input, as many reports start from them."""
    key = (s.sparkContext.applicationId, d, pair)
    if key not in _features:
        _features[key] = all_features(s, d, pair)
    return _features[key]


def seed_of(pairs: DataFrame, pair: str) -> DataFrame:
    """The cleaned seed without the held-out documents."""
    return N.clean_seed(pairs.filter(f"corpus = 'seed' and not ({HELD})"), PAIRS[pair])


def all_features(s: SparkSession, d: str, pair: str) -> DataFrame:
    """All pairs of both corpora with all features; the models of the features learn without the held-out documents."""
    pairs = bitext(s, d, pair)
    seed = seed_of(pairs, pair)
    others = table(s, d, "documents").filter("lang <> 'en'").select("lang", "text")
    return extract_features(pairs, seed, PAIRS[pair], others)


def labelled(feats: DataFrame, pair: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Labelled seed rows, crawled rows, and crawled rows by the best-criterion preset."""
    seed, crawl = feats.filter("corpus = 'seed'"), feats.filter("corpus = 'crawl'")
    rules = [(seed, f"seed_{pair}", KEEP[pair][0]), (crawl, f"crawl_{pair}", KEEP[pair][1]), (crawl, f"bic_{pair}", KEEP[pair][1])]
    return tuple(C.apply_cutoffs(df, S.scaled_preset(df, PRESETS[name], keep)) for df, name, keep in rules)


def scenarios(feats: DataFrame, pair: str) -> dict[str, DataFrame]:
    seed, crawl, best = labelled(feats, pair)
    two, three = NEGATIVES[pair]
    found = {"seed": C.scenario(seed, crawl, 1, 0), "crawl": C.scenario(seed, crawl, 2, two), "crawl_best": C.scenario(seed, best, 2, two), "union": C.scenario(seed, crawl, 3, three)}
    return {k: written(v.select("pair_id", "corpus", "failed_mask", "label", *FEATURES), k) for k, v in found.items()}


def model_table(s: SparkSession, d: str, pair: str) -> DataFrame:
    """model, scorer, positives, rows, rss, aic, bic, test_rows, accuracy, distinct_scores: four models by two classifiers."""
    out = []
    for name, rows in scenarios(pair_features(s, d, pair), pair).items():
        positives = rows.filter("label = 1").count()
        for kind in S.FITS:
            got = S.evaluate(rows, kind)[1]
            out.append((name, kind, positives, *(got[k] for k in ("rows", "rss", "aic", "bic", "test_rows", "accuracy", "distinct_scores"))))
    return s.createDataFrame(out, "model string, scorer string, positives long, rows long, rss double, aic double, bic double, test_rows long, accuracy double, distinct_scores long")


def model_choice(s: SparkSession, d: str, pair: str) -> DataFrame:
    crawl = pair_features(s, d, pair).filter("corpus = 'crawl'")
    found = S.select_model(crawl, S.scaled_preset(crawl, PRESETS[f"crawl_{pair}"], KEEP[pair][1]), NEGATIVES[pair][0])
    rows = [(i, r["candidate"], r["positives"], r["rows"], r["aic"], r["bic"], r["accuracy"]) for i, r in enumerate(found)]
    return s.createDataFrame(rows, "place int, candidate string, positives long, rows long, aic double, bic double, accuracy double")


def rankings(feats: DataFrame, pair: str) -> DataFrame:
    """Crawled pairs with a column of scores for each way to rank: four models' ways, and the baselines."""
    fit = feats.filter(f"not ({HELD})")
    sets = scenarios(fit, pair)
    crawl = feats.filter("corpus = 'crawl'")
    for name, model in (("plain", "crawl"), ("best_bic", "crawl_best"), ("union", "union")):
        crawl = S.fit_logistic(sets[model].filter(C.in_train())).score(crawl, name)
    # all fifteen features, and the stand-in for the organisers' scorer
    wide = C.scenario(None, C.apply_cutoffs(fit.filter("corpus = 'crawl'"), S.scaled_preset(fit.filter("corpus = 'crawl'"), PRESETS[f"crawl_{pair}"], KEEP[pair][1])), 2, NEGATIVES[pair][0])
    crawl = S.fit_logistic(wide.filter(C.in_train()), FEATURES + POTENTIAL).score(crawl, "fifteen")
    crawl = adequacy_fluency(fit.filter("corpus = 'seed'"), crawl).withColumnRenamed("p", "baseline")
    crawl = S.fit_forest(sets["crawl"].filter(C.in_train())).score(crawl, "forest")
    rule = C.apply_cutoffs(crawl, S.scaled_preset(fit.filter("corpus = 'crawl'"), PRESETS[f"crawl_{pair}"], KEEP[pair][1])).withColumnRenamed("label", "rule").drop("failed_mask")
    return written(rule.withColumns({"product": N.product_score(F.col("plain")), "length_only": F.col("len_ratio"), "random": C.portable_hash(F.col("pair_id"), 11) / F.lit(4294967296.0), "align_only": F.exp(-F.col("align_cost")), "lm_only": F.exp(-F.col("lm_avg")), "rule": F.col("rule").cast("double")}), "ranked")


RUNS = ["plain", "product", "best_bic", "union", "forest", "fifteen", "baseline", "rule", "align_only", "lm_only", "length_only", "random"]


def score_sets(s: SparkSession, d: str, pair: str) -> DataFrame:
    """pair_id, run, score of the submitted score sets: different aggregates of shared features."""
    ranked = rankings(pair_features(s, d, pair), pair)
    return ranked.select("pair_id", "plain", "product", "best_bic").unpivot("pair_id", ["plain", "product", "best_bic"], "run", "score")


def run_quality(s: SparkSession, d: str, pair: str) -> DataFrame:
    """run, auc against the known truth, for all ways to rank."""
    ranked = rankings(pair_features(s, d, pair), pair)
    long = ranked.unpivot(["pair_id", "is_parallel"], RUNS, "run", "score").withColumn("score", F.round("score", 6))
    return C.auc(long, "score", "is_parallel", "run")


def ablation(s: SparkSession, d: str, pair: str) -> DataFrame:
    """features, accuracy, bic: the used ten, the second detector instead of the first, all fifteen."""
    crawl = pair_features(s, d, pair).filter("corpus = 'crawl'")
    rows = written(C.scenario(None, C.apply_cutoffs(crawl, S.scaled_preset(crawl, PRESETS[f"crawl_{pair}"], KEEP[pair][1])), 2, NEGATIVES[pair][0]), "rows")
    second = [f.replace("lid1", "lid2") for f in FEATURES]
    out = []
    for name, features in (("ten", FEATURES), ("second_detector", second), ("fifteen", FEATURES + POTENTIAL)):
        scored = written(S.fit_logistic(rows.filter(C.in_train()), features).score(rows), "scored")
        crit = C.information_criteria(scored, k=len(features)).first()
        out.append((name, len(features), C.accuracy(scored.filter(~C.in_train())).first()["accuracy"], crit["aic"], crit["bic"]))
    return s.createDataFrame(out, "features string, k int, accuracy double, aic double, bic double")


def truth_table(s: SparkSession, d: str, pair: str) -> DataFrame:
    """run, average_precision: of the crawled pairs against the known truth."""
    ranked = rankings(pair_features(s, d, pair), pair)
    return C.average_precision(ranked.unpivot(["pair_id", "is_parallel"], RUNS, "run", "score").withColumn("score", F.round("score", 6)), "score", "is_parallel", "run")


def document_quality(s: SparkSession, d: str, pair: str) -> DataFrame:
    """quality, documents, score: mean plain score of the pairs of labelled documents."""
    ranked = rankings(pair_features(s, d, pair), pair)
    means = ranked.groupBy(F.expr("pair_id div 100000").alias("doc_id")).agg(F.avg("plain").alias("score"))
    return means.join(table(s, d, "labels"), "doc_id").groupBy("quality").agg(F.count("*").alias("documents"), F.round(F.avg("score"), 6).alias("score"))


def align_figure(s: SparkSession, d: str, pair: str) -> DataFrame:
    """bin, lo, n, cutoff: distribution of the alignment cost of the crawled pairs, and the valley between its modes (null: none)."""
    # of the features only this one is needed, so only its models are fitted
    seed = written(seed_of(bitext(s, d, pair), pair).select("pair_id", "src", "tgt"), "seed")
    pairs = written(bitext(s, d, pair).filter("corpus = 'crawl'").select("pair_id", "src", "tgt"), "pairs")
    crawl = written(alignment_feature(pairs, seed).select("align_cost"), "costs")
    top = float(crawl.agg(F.max("align_cost")).first()[0] or 1.0)
    cut = C.valley_cutoff(crawl, "align_cost", 0.0, top)
    return C.histogram(crawl, "align_cost", 0.0, top, 64).select("bin", (F.col("bin") * top / 64).alias("lo"), "n", F.lit(cut).cast("double").alias("cutoff"))


def criteria_table(s: SparkSession, d: str, pair: str) -> DataFrame:
    """rule, scorer, aic, bic: the first chosen cut-offs against those that optimise the criteria."""
    rows = model_table(s, d, pair).filter("model in ('crawl', 'crawl_best')")
    return rows.select(F.when(F.col("model") == "crawl", "chosen").otherwise("best_bic").alias("rule"), "scorer", "aic", "bic")


def proxy_table(s: SparkSession, d: str, pair: str, runs: list[str], millions: list[int]) -> DataFrame:
    """run, budget, bleu: BLEU of glosses learnt from the sample that each way to rank buys."""
    ranked = rankings(pair_features(s, d, pair), pair).filter(f"not ({HELD})")
    held = written(bitext(s, d, pair).filter(f"{HELD} and kind in (0, 1)").select("pair_id", "src", "tgt_true"), "held")
    total = ranked.agg(F.sum("src_words")).first()[0] or 0
    out = None
    for run in runs:
        for m in millions:
            sample = select_by_word_budget(ranked, int(total * m / 40.6), run).select("pair_id", "src", "tgt")
            row = proxy_bleu(sample, held).select(F.lit(run).alias("run"), F.lit(m).alias("millions"), "bleu")
            out = row if out is None else out.unionByName(row)
    return out


for _p in "AB":
    query(f"features_all_{_p}")(lambda s, d, p=_p: pair_features(s, d, p).select("pair_id", "corpus", *FEATURES, *POTENTIAL, "len_ratio"))
    query(f"model_table_{_p}")(lambda s, d, p=_p: model_table(s, d, p))
    query(f"model_choice_{_p}")(lambda s, d, p=_p: model_choice(s, d, p))
    query(f"score_sets_{_p}")(lambda s, d, p=_p: score_sets(s, d, p))
    query(f"ablation_{_p}")(lambda s, d, p=_p: ablation(s, d, p))
    query(f"average_precision_{_p}")(lambda s, d, p=_p: truth_table(s, d, p))
    query(f"document_quality_{_p}")(lambda s, d, p=_p: document_quality(s, d, p))
    query(f"align_histogram_{_p}")(lambda s, d, p=_p: align_figure(s, d, p))
    query(f"criteria_table_{_p}")(lambda s, d, p=_p: criteria_table(s, d, p))
    query(f"run_quality_{_p}")(lambda s, d, p=_p: run_quality(s, d, p))
    query(f"proxy_bleu_5_{_p}")(lambda s, d, p=_p: proxy_table(s, d, p, ["baseline", "plain", "product", "best_bic", "random"], [5]))
    query(f"proxy_bleu_budgets_{_p}")(lambda s, d, p=_p: proxy_table(s, d, p, ["plain", "product"], [1, 5, 10]))


@query("numeral_similarity")
def _similarity(s: SparkSession, d: str) -> DataFrame:
    return numeral_similarity(_digit_rows(s, d), "x", "y").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "x", "y", F.round("numeral_sim", 6).alias("numeral_sim"))
