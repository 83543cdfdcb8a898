"""Classifiers of cut-off labels whose probability ranks the pairs, and the choice among label rules."""

from __future__ import annotations

from pyspark.ml.classification import LogisticRegression, RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.operators import cutoffs as C
from pairsieve.spec import BELOW, FEATURES, CutoffPreset

#: Features whose unit depends on the model at hand, so that their cut-offs are set from the data.
MODEL_UNITS = ["align_cost", "lm_src_h", "lm_tgt_h"]


class Scorer:
    """A fitted classifier with the features that it reads."""

    def __init__(self, model, features: list[str]):
        self.model, self.features = model, features

    def score(self, df: DataFrame, out: str = "p") -> DataFrame:
        cols = df.columns
        return self.model.transform(_assembled(df, self.features)).select(*cols, vector_to_array("probability")[1].alias(out))


def _assembled(df: DataFrame, features: list[str]) -> DataFrame:
    return VectorAssembler(inputCols=features, outputCol="__features").transform(df)


def fit_logistic(df: DataFrame, features: list[str] = FEATURES, regularisation: float = 1e-5, rounds: int = 60) -> Scorer:
    """Iterations aggregate gradients in a tree; only ten numbers a row are read."""
    lr = LogisticRegression(featuresCol="__features", labelCol="label", maxIter=rounds, regParam=regularisation, standardization=True)
    return Scorer(lr.fit(_assembled(df.select("label", *features), features)), features)


def fit_forest(df: DataFrame, features: list[str] = FEATURES, trees: int = 20, depth: int = 10, seed: int = 1) -> Scorer:
    rf = RandomForestClassifier(featuresCol="__features", labelCol="label", numTrees=trees, maxDepth=depth, seed=seed)
    return Scorer(rf.fit(_assembled(df.select("label", *features), features)), features)


FITS = {"logistic": fit_logistic, "forest": fit_forest}


def scaled_preset(df: DataFrame, preset: CutoffPreset, keep: float) -> CutoffPreset:
    """``preset`` with the cut-offs of model features moved so that about ``keep`` of the pairs pass; blanks stay blank."""
    open_ = [f for f in MODEL_UNITS if preset.cutoffs.get(f) is not None]
    fixed = CutoffPreset(preset.name, {f: (None if f in MODEL_UNITS else c) for f, c in preset.cutoffs.items()})
    if not open_:
        return fixed
    labelled = C.apply_cutoffs(df, fixed)
    passing = labelled.filter("label = 1")
    n, m = labelled.count(), passing.count()
    if m == 0:
        return fixed
    found = C.balance_cutoffs(passing, open_, min(1.0, keep * n / m))
    # quantiles are values of the data; the strict comparison must let them pass
    moved = {f: c + (1e-9 if f in BELOW else -1e-9) * max(1.0, abs(c)) for f, c in found.items()}
    return CutoffPreset(preset.name, {**fixed.cutoffs, **moved})


#: Label rules to choose among: which cut-offs are blank, and the punctuation cut-off if it is moved.
CANDIDATES: dict[str, tuple[tuple[str, ...], float | None]] = {
    "all": ((), None),
    "no_align": (("align_cost",), None),
    "no_lm": (("lm_src_h", "lm_tgt_h"), None),
    "no_align_no_lm": (("align_cost", "lm_src_h", "lm_tgt_h"), -2.0),
    "no_align_loose_punct": (("align_cost",), -2.0),
    "no_numerals": (("numeral_sim",), None),
    "no_punct": (("term_punct",), None),
}


def candidate(preset: CutoffPreset, name: str) -> CutoffPreset:
    blank, punct = CANDIDATES[name]
    cuts = {f: (None if f in blank else c) for f, c in preset.cutoffs.items()}
    if punct is not None:
        cuts["term_punct"] = punct
    return CutoffPreset(name, cuts)


def evaluate(rows: DataFrame, kind: str, form: str = "rss") -> tuple[Scorer, dict]:
    """Fits on 70 % of labelled ``rows``; accuracy and softness on the rest, criteria over all rows."""
    scorer = FITS[kind](rows.filter(C.in_train()))
    scored = scorer.score(rows).persist()
    acc = C.accuracy(scored.filter(~C.in_train())).first()
    crit = C.information_criteria(scored, form=form).first()
    soft = C.granularity(scored, "p").first()
    scored.unpersist()
    return scorer, {"rows": crit["n"], "rss": crit["rss"], "aic": crit["aic"], "bic": crit["bic"], "test_rows": acc["n"], "accuracy": acc["accuracy"], "distinct_scores": soft["distinct_scores"]}


def select_model(crawl: DataFrame, preset: CutoffPreset, ratio: float = 2.5, names: list[str] | None = None) -> list[dict]:
    """One entry a candidate rule (scenario 2, logistic), the lowest BIC first."""
    found = []
    for name in names or list(CANDIDATES):
        labelled = C.apply_cutoffs(crawl, candidate(preset, name))
        rows = C.scenario(None, labelled, 2, ratio).persist()
        positives = rows.filter("label = 1").count()
        if 0 < positives < rows.count():
            found.append({"candidate": name, "positives": positives, **evaluate(rows, "logistic")[1]})
        rows.unpersist()
    return sorted(found, key=lambda r: (r["bic"], r["candidate"]))
