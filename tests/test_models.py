import random

from pyspark.sql import functions as F

from pairsieve.functions.numerals import matching_ratio, numeral_similarity
from pairsieve.operators import aligner as A
from pairsieve.operators import cutoffs as C
from pairsieve.operators import scorers as S
from pairsieve.operators.proxy import proxy_bleu
from pairsieve.operators.storage import shared_path
from pairsieve.plans import models as M
from pairsieve.sources import files
from pairsieve.sources.bitext import bitext, table
from pairsieve.spec import FEATURES, PRESETS


def test_matching_ratio_depends_on_the_order():
    assert matching_ratio("tide", "diet") == 0.25 and matching_ratio("diet", "tide") == 0.5
    assert matching_ratio("", "") == 1.0 and matching_ratio("1234", "1243") == 0.75


def test_numeral_similarity_matches_brute_force(spark):
    rng = random.Random(3)
    rows = [(i, "".join(rng.choices("123", k=rng.randrange(7))), "".join(rng.choices("123", k=rng.randrange(7)))) for i in range(300)] + [(300, None, "1"), (301, "", "")]
    df = spark.createDataFrame(rows, "i long, x string, y string")
    got = {r["i"]: r["v"] for r in numeral_similarity(df, "x", "y", "v").collect()}
    assert got == {i: None if x is None else matching_ratio(x, y) for i, x, y in rows}
    early = {r["i"]: r["v"] for r in numeral_similarity(df, "x", "y", "v", at_least=0.5).collect()}
    assert all((early[i] or 0) >= 0.5 if (got[i] or 0) >= 0.5 else (early[i] or 0) < 0.5 for i in got)


def _features(spark, n=1500):
    rng = random.Random(5)
    rows = []
    for i in range(n):
        good = rng.random() < 0.4
        near = lambda a, b: rng.gauss(a if good else b, 1.0)
        rows.append((i, near(2, 5), near(4, 7), near(4, 7), max(0.0, near(3, 0)), max(0.0, near(3, 0)), rng.random(), rng.random(), -abs(near(0, 2)), rng.random(), float(rng.random() < 0.9)))
    return spark.createDataFrame(rows, "pair_id long, " + ", ".join(f"{f} double" for f in FEATURES))


def test_forest_is_more_accurate_and_less_soft_than_regression(spark):
    rows = C.apply_cutoffs(_features(spark), PRESETS["crawl_A"]).persist()
    lr, rf = (S.evaluate(rows, k)[1] for k in ("logistic", "forest"))
    assert rf["accuracy"] > lr["accuracy"] and rf["aic"] > lr["aic"] and rf["bic"] < lr["bic"]
    assert rf["distinct_scores"] < lr["distinct_scores"]


def test_scaled_preset_keeps_about_the_share_and_the_blanks(spark):
    df = _features(spark).persist()
    moved = S.scaled_preset(df, PRESETS["crawl_A"], 0.1)
    assert abs(C.apply_cutoffs(df, moved).agg(F.avg("label")).first()[0] - 0.1) < 0.02
    assert S.scaled_preset(df, PRESETS["bic_A"], 0.1).cutoffs["align_cost"] is None


def _parallel(spark, n=120):
    rng = random.Random(9)
    words = [f"w{i}" for i in range(30)]
    sents = [[rng.choice(words) for _ in range(rng.randrange(2, 9))] for _ in range(n)]
    return spark.createDataFrame([(i, " ".join(s), " ".join(f"x{w}" for w in s)) for i, s in enumerate(sents)], "pair_id long, src string, tgt string")


def test_aligner_finds_known_links_and_ignores_partitioning(spark):
    df = _parallel(spark)
    gold = A.start(df).select("pair_id", F.expr("transform(sequence(0, size(fs) - 1), j -> struct(j as i, j as j))").alias("links"))
    state, priors = A.train(df, 3)
    assert A.alignment_error(A.links_of(state), gold).first()["error_rate"] < 0.05
    again, _ = A.train(df.repartition(7), 3)
    key = lambda s: sorted((r["pair_id"], tuple(r["links"])) for r in s.collect())
    assert key(state) == key(again)
    noisy = df.withColumn("tgt", F.reverse("tgt"))
    mean = lambda d: A.link_cost(A.apply_priors(d, priors)).agg(F.avg("align_cost")).first()[0]
    assert mean(df) < mean(noisy)


def test_symmetrisation(spark):
    mk = lambda ls: spark.createDataFrame([(1, ls)], "pair_id long, links array<struct<i:int,j:int>>")
    f, b = mk([(0, 0), (1, 1)]), mk([(0, 0), (2, 1)])
    assert A.symmetrise(f, b).first()["links"] == [(0, 0)]
    assert set(A.symmetrise(f, b, "union").first()["links"]) == {(0, 0), (1, 1), (2, 1)}


def test_proxy_translation_prefers_parallel_samples(spark):
    df = _parallel(spark)
    held = df.withColumn("tgt_true", F.col("tgt"))
    shuffled = df.select("pair_id", "src").join(df.select((F.col("pair_id") + 1).alias("pair_id"), "tgt"), "pair_id")
    good, bad = (proxy_bleu(x, held).first()["bleu"] for x in (df, shuffled))
    assert good > bad


def test_files_round_trip(spark):
    rows = [(1, 'a "quoted"\ttab', " blanks "), (2, "", "\\ back"), (3, "ü,;", "|")]
    df = spark.createDataFrame(rows, files.PAIR)
    path = shared_path(spark, "tsv")
    files.write_tsv(df, path)
    assert sorted(map(tuple, files.read_tsv(spark, path).collect())) == rows
    path = shared_path(spark, "json")
    files.write_json(df, path)
    assert sorted(map(tuple, files.read_json(spark, path).collect())) == rows


def test_features_cover_held_out_documents(spark, monkeypatch):
    d, seen = "/root/testdata/sf0.001", {}

    def extract(pairs, seed, spec, others):
        seen.update(seed=seed, others=others)
        return pairs

    monkeypatch.setattr(M, "extract_features", extract)
    got = M.pair_features(spark, d, "A")
    assert got.filter(M.HELD).count() > 0 and got.count() == bitext(spark, d, "A").count()
    assert seen["seed"].filter(M.HELD).count() == 0 < seen["seed"].count()
    assert seen["others"].count() == table(spark, d, "documents").filter("lang <> 'en'").count()
