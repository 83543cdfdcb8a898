"""Findings of round 3: lexical EM by blocks of target words inside tasks."""

import pytest
from pyspark.sql import functions as F

from pairsieve.functions.native import cut_words, words
from pairsieve.operators import lexblocks as B
from pairsieve.operators import lexical as L

ROWS = [(i, f"The{'  ' if i % 3 else ' '}a{i % 3} b{i % 5} the c{i % 7}", f"x{i % 3} y{i % 5} z{i % 7} x0") for i in range(60)] + [(60, "", "x1 x1"), (61, "the", " "), (62, "the", "verylongwordindeed new")]


@pytest.fixture(params=[(10**7, 10**6), (40, 7)])
def sizes(request, monkeypatch):
    """One block, and many with target words that are worked on alone and in parts."""
    monkeypatch.setattr(B, "CELLS", request.param[0])
    monkeypatch.setattr(B, "CHUNK", request.param[1])


def _joined(df, rounds):
    pairs, t = L.cooccurrences(df).select("pair_id", "j", "f", "n", "e"), None
    for _ in range(rounds):
        t = L.em_round(pairs, t).localCheckpoint()
    return t


@pytest.mark.parametrize("rounds", [1, 2, 3])
def test_em_by_blocks_is_that_of_the_joins_and_shuffles_no_cells(spark, sizes, rounds):
    df = spark.createDataFrame(ROWS, "pair_id long, src string, tgt string")
    got = L.ibm1(df, rounds)
    assert {(r["e"], r["f"]): pytest.approx(r["t"], abs=1e-12) for r in got.collect()} == {(r["e"], r["f"]): r["t"] for r in _joined(df, rounds).collect()}
    assert "Join" not in got._jdf.queryExecution().executedPlan().toString()


def test_costs_by_blocks_are_those_of_the_joins(spark, sizes):
    df = spark.createDataFrame(ROWS, "pair_id long, src string, tgt string")
    more = df.unionByName(df.select(-F.col("pair_id") - 1, F.concat("tgt", F.lit(" a1 a1")).alias("src"), F.concat("tgt", F.lit(" z1 z1 unseen")).alias("tgt")).toDF("pair_id", "src", "tgt"))
    want = {r["pair_id"]: r["align_cost"] for r in L.align_cost(more, _joined(df, 2)).collect()}
    got = {r["pair_id"]: pytest.approx(r["align_cost"], abs=1e-9) for r in L.align_costs(df, [more])[0].collect()}
    assert len(want) == 124 and got == want


@pytest.mark.parametrize("swap", [False, True])
def test_links_by_blocks_are_those_of_the_joins(spark, sizes, swap):
    df = spark.createDataFrame(ROWS, "pair_id long, " + ("tgt string, src string" if swap else "src string, tgt string"))
    pairs = L.cooccurrences(df, 10, cut_words)
    want = L.best_links(pairs.drop("n"), L.em_round(pairs.select("pair_id", "j", "f", "n", "e"), None))
    rows = lambda t: sorted((r["pair_id"], r["i"], r["j"]) for r in t.collect())
    assert rows(L.first_links(df, 10, words)) == rows(want)


def test_repeated_pairs_meet_by_the_joins(spark):
    df = spark.createDataFrame(ROWS + ROWS[:3], "pair_id long, src string, tgt string")
    want = {r["pair_id"]: r["align_cost"] for r in L.align_cost(df, _joined(df, 2)).collect()}
    assert {r["pair_id"]: pytest.approx(r["align_cost"], abs=1e-9) for r in L.align_costs(df, [df])[0].collect()} == want


def test_nothing_to_learn_from(spark):
    df = spark.createDataFrame(ROWS, "pair_id long, src string, tgt string")
    assert L.ibm1(df.limit(0), 2).count() == 0 and L.first_links(df.limit(0)).count() == 0
    assert {round(r["align_cost"], 4) for r in L.align_costs(df.limit(0), [df])[0].collect()} == {13.8155}


def test_the_baseline_learns_once_for_all_pairs_and_joins_no_cells(spark, monkeypatch):
    from pairsieve.operators import baseline as S

    monkeypatch.setattr(L, "cooccurrences", None)  # a row for each pair of words was made before
    df = spark.createDataFrame(ROWS, "pair_id long, src string, tgt string")
    learn, mine = S.signs([df.filter("pair_id < 30"), df], df)
    want = {r["pair_id"]: r["align_cost"] for r in L.align_costs(df, [df])[0].collect()}
    got = {r["pair_id"]: r["adequacy"] for r in mine.collect()}
    assert len(got) == 63 and {k: pytest.approx(got[k], abs=1e-9) for k in want} == want
    assert learn.count() == 30 and {r["adequacy"] for r in mine.filter("pair_id in (60, 61)").collect()} == {13.8155}
