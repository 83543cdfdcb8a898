import math

from pyspark.sql import functions as F

from pairsieve.functions import native as N
from pairsieve.operators.cutoffs import criteria_from
from pairsieve.operators.select import select_by_word_budget
from pairsieve.plans import registry


def one(spark, expr, **cols):
    return spark.createDataFrame([tuple(cols.values())], list(cols)).select(expr.alias("x")).first()[0]


def test_terminal_punctuation(spark):
    s, t = F.col("s"), F.col("t")
    for a, b, raw in [("a.", "b.", 0), ("a", "b.", 1), ("a...", "b.", 0), ("a!!", "b", 3), ("a", "b", 0)]:
        got = one(spark, N.term_punct(s, t), s=a, t=b)
        assert abs(got + math.log(raw + 1)) < 1e-12 and math.copysign(1, got + 0.0) in (1.0, -1.0)


def test_char_score(spark):
    c = F.col("s")
    r = r"\x{0900}-\x{097F}"
    assert one(spark, N.char_score(c, r), s="कख!") == 1.0
    assert one(spark, N.char_score(c, r), s="कa") == 0.5
    assert one(spark, N.char_score(c, r), s="!?") == 0.0


def test_numerals(spark):
    assert one(spark, N.digits(F.col("s")), s="a 03 and 120") == "312"
    assert one(spark, N.multiset_bound(F.col("x"), F.col("y")), x="1234", y="1243") == 1.0
    assert one(spark, N.length_bound(F.col("x"), F.col("y")), x="12", y="") == 0.0


def test_criteria_literals():
    aic, bic = criteria_from(10, 840_000, 3.0)
    assert round(aic, 1) == 17.8 and abs(bic + 1.05e7) < 1e5
    aic, bic = criteria_from(10, 840_000, 4.22e4)
    assert round(aic, 1) == -1.3 and abs(bic + 2.51e6) < 1e4


def test_budget_selection(spark):
    rows = [(i, ((i * 37) % 101) / 101, 1 + i % 7) for i in range(500)]
    df = spark.createDataFrame(rows, "pair_id long, score double, src_words long")
    for budget in (0, 1, 50, 700, 10**6):
        want, used = set(), 0
        for i, _, w in sorted(rows, key=lambda r: (-r[1], r[0])):
            if used >= budget:
                break
            want.add(i)
            used += w
        got = {r["pair_id"] for r in select_by_word_budget(df, budget, "score").collect()}
        assert got == want


def test_language_counts_cover_all_documents(spark, tmp_path):
    spark.createDataFrame([(1, "ab", "en"), (2, "ab", "en"), (3, "xyz", "de"), (None, "ab", "en")], "doc_id long, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {r["lang"]: (r["grams"], r["n"]) for r in registry.queries()["lid_char_counts"](spark, str(tmp_path)).collect()}
    assert got == {"en": (2, 6), "de": (3, 3)}
