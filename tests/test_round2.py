"""Findings of round 2: what is shuffled, counted in tasks and read from tables."""

import random

from pyspark.sql import functions as F

from pairsieve.operators import features as X
from pairsieve.operators import gramarrays as R
from pairsieve.operators import lexical as L
from pairsieve.operators import ngram as G
from pairsieve.operators.storage import written
from pairsieve.plans.registry import queries
from pairsieve.sources.bitext import bitext
from pairsieve.spec import PAIRS

SF = "/root/testdata/sf0.001"


def test_sentences_are_not_shuffled(spark):
    plan = bitext(spark, SF, "A")._jdf.queryExecution().optimizedPlan().toString()
    assert "windowspecdefinition(doc_id" not in plan


def test_first_round_of_em_needs_no_window(spark):
    rows = spark.createDataFrame([(1, "a b", "x y"), (2, "a", "x")], "pair_id long, src string, tgt string")
    first = L.em_round(L.cooccurrences(rows), None)
    assert "Window" not in first._jdf.queryExecution().optimizedPlan().toString()
    got = {(r["e"], r["f"]): round(r["t"], 6) for r in first.collect()}
    assert got == {("a", "x"): 0.75, ("a", "y"): 0.25, ("b", "x"): 0.5, ("b", "y"): 0.5}


def test_grams_counted_in_tasks(spark):
    texts = ["Abc abc", "", "x", None, "é𝒳ß 12", "a b a b"]
    df = spark.createDataFrame([("en" if i % 2 else None, t) for i, t in enumerate(texts)], "lang string, text string")
    slow = L.char_grams(df, "text").groupBy("lang", "g").agg(F.count("*").alias("c"))
    assert sorted(map(str, L.char_gram_counts(df).collect())) == sorted(map(str, slow.collect()))


def test_presets_read_documents(spark):
    found = queries()["presets"](spark, SF)
    assert any("documents" in f for f in found.inputFiles())
    assert all(r["passed"] is None or 0 <= r["passed"] <= r["pairs"] for r in found.collect())


def _sentences(spark, n=400):
    rng = random.Random(8)
    words = ["".join(rng.choice("abcdé") for _ in range(rng.randint(1, 5))) for _ in range(40)]
    phrases = [[rng.choice(words) for _ in range(rng.randint(3, 8))] for _ in range(12)]
    rows = [(i, " ".join(rng.choice(phrases) + [rng.choice(words) for _ in range(rng.randint(0, 4))])) for i in range(n)]
    return spark.createDataFrame([*rows, (n, ""), (n + 1, None)], "pair_id long, src string")


def test_models_of_arrays_equal_those_of_joins(spark, monkeypatch):
    df = _sentences(spark)
    text = G.subwords(df, "pair_id", "src", G.learn_merges(G.word_counts(df, "src"), 60))
    grown = G.grow(text, 8, 0.5)
    want = [t.count() for t in G.prune(grown, 1.0)]
    model = G.estimate(G.prune(grown, 1.0))
    per = {unit: {r["pair_id"]: r["entropy"] for r in G.entropy(text, "pair_id", model, unit).collect()} for unit in ("token", "word")}
    codes = written(R.coded(df, "pair_id", "src", G.learn_merges(G.word_counts(df, "src"), 60)), "codes")
    assert len(want) > 3 and want != [t.count() for t in grown]
    for parts, most in ((1, 10**6), (3, 10**6), (5, 500)):
        monkeypatch.setattr(R, "TASK_GRAMS", most)
        pruned = R.prune(R.grow(codes, 8, 0.5, parts=parts), 1.0)
        assert [len(pruned.ones.g), *map(sum, pruned.sizes[1 : pruned.orders])] == want
        got = {r["pair_id"]: (r["per_token"], r["per_word"]) for r in R.entropies(codes, "pair_id", pruned).collect()}
        assert got.keys() == per["token"].keys()
        assert all(abs(v[0] - per["token"][k]) < 1e-9 and abs(v[1] - per["word"][k]) < 1e-9 for k, v in got.items())


def test_entropies_shuffle_no_tokens(spark):
    df = _sentences(spark)
    plan = R.entropies_of(df, "src", df)._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "Generate" not in plan


def test_too_large_models_are_left_to_joins(spark, monkeypatch):
    df = _sentences(spark, 60)
    key = lambda t: [(r["pair_id"], round(r["per_token"], 9), round(r["per_word"], 9)) for r in t.orderBy("pair_id").collect()]
    want = key(R.entropies_of(df, "src", df))
    monkeypatch.setattr(R, "PART_GRAMS", 1)
    monkeypatch.setattr(R, "TASK_GRAMS", 1)
    assert key(R.entropies_of(df, "src", df)) == want


def test_features_score_unseen_text_inside_tasks(spark, monkeypatch):
    seed = _sentences(spark, 60).filter("src <> ''").withColumn("tgt", F.reverse("src"))
    df = seed.withColumn("src", F.concat(F.reverse("src"), F.lit(" zz? "), "src"))
    learnt, model = G.train_subword_model(seed, "src")
    want = {r["pair_id"]: r["entropy"] for r in G.entropy(G.subwords(df, "pair_id", "src", learnt), "pair_id", model).collect()}

    def joins(*a, **kw):
        raise AssertionError("tokens are joined")

    monkeypatch.setattr(G, "token_scores", joins)
    monkeypatch.setattr(X.N, "native_features", lambda df, spec: df.withColumns({c: F.lit(0.0) for c in ("char_en", "char_fg", "term_punct", "corpus_ok")}))
    monkeypatch.setattr(X, "numeral_similarity", lambda df: df.withColumn("numeral_sim", F.lit(0.0)))
    monkeypatch.setattr(X.A, "align_both", lambda seed, df, sweeps: df.select("pair_id", F.lit(1.0).alias("align_cost")))
    got = {r["pair_id"]: r["lm_src_h"] for r in X.extract_features(df, seed, PAIRS["A"]).collect()}
    assert got.keys() == want.keys() and all(abs(v - want[k]) < 1e-9 for k, v in got.items())


def test_byte_grams_are_counted_and_looked_up_in_tasks(spark):
    rows = [(1, "en", "Aab ab"), (2, "de", "über"), (3, "de", ""), (4, "de", None), (5, None, "ab"), (6, "en", "ab ÄB")]
    docs = spark.createDataFrame(rows, "id long, lang string, text string").repartition(3)
    want = {}
    for _, lang, text in rows:
        b = (text or "").lower().encode()
        grams = [b[i : i + n].hex().upper() for n in range(1, 5) for i in range(len(b) - n + 1)]
        for g in set(grams) if lang else ():
            c, n = want.get((lang, g), (0, 0))
            want[lang, g] = c + 1, n + grams.count(g)
    counts = L.byte_gram_counts(docs, "text", "lang")
    assert {(r["lang"], r["g"]): (r["c"], r["n"]) for r in counts.collect()} == want
    model = written(L.train_byte_language(docs, "text", "lang"))
    found = L.detect_byte_language(docs, "id", "text", model)
    assert "Generate" not in found._jdf.queryExecution().optimizedPlan().toString()
    L.HELD_GRAMS, kept = 0, L.HELD_GRAMS  # as a model that is too large for tasks: each gram is joined
    try:
        joined = L.detect_byte_language(docs, "id", "text", model).collect()
    finally:
        L.HELD_GRAMS = kept
    assert sorted(found.collect()) == sorted(joined) and {r["id"] for r in joined} == {1, 2, 5, 6}


def test_segments_equal_those_of_one_merge_at_a_time():
    def plain(word, rank):
        s = [*word[:-1], word[-1] + G.WORD_END]
        while found := [p for p in zip(s, s[1:], strict=False) if p in rank]:
            s = G.merged(s, min(found, key=rank.get))
        return s

    r = random.Random(3)
    for _ in range(300):
        symbols, rank = ["a", "b", "c", "a" + G.WORD_END, "b" + G.WORD_END], {}
        for _ in range(r.randrange(12)):
            p = r.choice([x for x in symbols if not x.endswith(G.WORD_END)]), r.choice(symbols)
            rank.setdefault(p, len(rank))
            symbols.append("".join(p))
        word = "".join(r.choice("abc") for _ in range(r.randint(1, 14)))
        assert G.segment(word, rank) == plain(word, rank)
