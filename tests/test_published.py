import math
import random
from collections import Counter

from pyspark.sql import functions as F

from pairsieve.functions.native import words
from pairsieve.operators import aligner as A
from pairsieve.operators import cutoffs as C
from pairsieve.operators import ngram as G


def test_words_part_punctuation(spark):
    got = spark.createDataFrame([("He said: \"no!\" … क्ष २३.", None)], "t string, u string").select(words(F.col("t")).alias("w"), words(F.col("u")).alias("n")).first()
    assert got["w"] == ["he", "said", ":", '"', "no", "!", '"', "…", "क्ष", "२३", "."] and got["n"] is None


def test_links_grow_from_the_intersection():
    one, other = {(0, 0), (1, 1), (2, 3)}, {(0, 0), (1, 2), (4, 4)}
    assert A.grow(one, other, False) == [(0, 0), (1, 1), (1, 2), (2, 3)]
    assert A.grow(one, other, True) == [(0, 0), (1, 1), (1, 2), (2, 3), (4, 4)]
    assert A.grow(set(), set(), True) == []


def test_priors_of_symmetrised_links(spark):
    df = spark.createDataFrame([(1, "a b b", "x y z")], "pair_id long, src string, tgt string")
    links = spark.createDataFrame([(1, [(0, 0), (1, 1), (2, 1)])], "pair_id long, links array<struct<i:int,j:int>>")
    forward, backward = A.symmetrised_priors(df, links)
    rows = lambda t: {tuple(r) for r in t.collect()}
    assert rows(forward.lexical) == {("a", "x", 1), ("b", "y", 2), ("", "z", 1)} and rows(forward.fertility) == {("a", 1, 1), ("b", 1, 2)} and rows(forward.jump) == {(1, 1)}
    assert rows(backward.fertility) == {("x", 1, 1), ("y", 2, 1), ("z", 0, 1)}


def test_merges_match_brute_force(spark):
    rng = random.Random(2)
    counts = Counter("".join(rng.choice("abc") for _ in range(rng.randint(1, 7))) for _ in range(60))
    df = spark.createDataFrame(list(counts.items()), "word string, c long")
    held = {w: [*w[:-1], w[-1] + G.WORD_END] for w in counts}
    want = []
    for _ in range(12):
        pairs = Counter()
        for w, s in held.items():
            for p in zip(s, s[1:], strict=False):
                pairs[p] += counts[w]
        top = min(pairs, key=lambda p: (-pairs[p], p))
        want.append(top)
        held = {w: G.merged(s, top) for w, s in held.items()}
    got = G.learn_merges(df, 12)
    assert got == want
    assert all(G.segment(w, {p: i for i, p in enumerate(got)}) == s for w, s in held.items())


def test_variable_order_models_sum_to_one(spark):
    rng = random.Random(4)
    rows = [(i, [G.BEGIN, *rng.choice([["a", "b", "c", "d"], ["a", "c"], ["b", "b", "a", "d"], ["a", "b", "c", "a"]]), G.END], 4) for i in range(40)]
    text = spark.createDataFrame(rows, "pair_id long, t array<string>, n_words int")
    grown = G.grow(text, max_order=6, price=0.5)
    pruned = G.prune(grown, eps=6.0)
    assert len(grown) > 2 and sum(t.count() for t in pruned) < sum(t.count() for t in grown)
    vocabulary = ["a", "b", "c", "d", G.END, "?"]
    for orders in (grown, pruned):
        model = G.estimate(orders)
        for context in ([G.BEGIN], [G.BEGIN, "a"], [G.BEGIN, "a", "b"], ["d", "d"], ["b", "c"]):
            tests = spark.createDataFrame([(k, [*context, w], 1) for k, w in enumerate(vocabulary)], "pair_id long, t array<string>, n_words int")
            last = G.token_scores(tests, "pair_id", model).filter(F.col("i") == len(context)).collect()
            assert abs(sum(math.exp(r["logp"]) for r in last) - 1) < 1e-9


def test_average_precision_and_auc_match_brute_force(spark):
    rng = random.Random(6)
    rows = [(rng.randrange(12) / 7, rng.randrange(2)) for _ in range(80)]
    df = spark.createDataFrame(rows, "s double, y int")
    pos = [s for s, y in rows if y]
    neg = [s for s, y in rows if not y]
    assert abs(C.auc(df, "s", "y").first()["auc"] - sum((a > b) + (a == b) / 2 for a in pos for b in neg) / len(pos) / len(neg)) < 1e-6
    want = sum(sum(x >= s for x in pos) / sum(x >= s for x, _ in rows) for s in pos) / len(pos)
    assert abs(C.average_precision(df, "s", "y").first()["average_precision"] - want) < 1e-6
