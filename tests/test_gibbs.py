"""Findings on the sampled aligner: steps of many pairs at once, long pairs, and counts that tasks hold or join."""

import tracemalloc

import numpy as np
import pytest

from pairsieve.operators import aligner as A
from pairsieve.operators import gibbs as B
from pairsieve.plans import models as M


def _facts(rng):
    words = np.concatenate([[B.NULL], rng.integers(1, 1 << 60, 200)])
    pairs = np.unique(np.stack([rng.choice(words, 3000), rng.choice(words[1:], 3000)], 1), axis=0)
    return words, B.Facts(pairs[:, 0], pairs[:, 1], rng.integers(1, 9, len(pairs)).astype(float), words, rng.integers(0, 50, (len(words), 6)).astype(float), B.log_jumps({1: 50, 0: 7, -1: 3, 8: 2}), 0.01)


def _texts(rng, words, sizes):
    n = np.array(sizes)
    return rng.choice(np.append(words[1:], [5, 9]), int(n.sum())), np.cumsum(n) - n, n


@pytest.mark.parametrize(("jump", "fert"), [(False, False), (True, False), (True, True)])
def test_long_pairs_get_the_links_of_the_dense_way(monkeypatch, jump, fert):
    rng = np.random.default_rng(1)
    words, facts = _facts(rng)
    e, f = _texts(rng, words, rng.integers(1, 90, 40)), _texts(rng, words, rng.integers(1, 90, 40))
    links = B.diagonal(e[2], f[2])
    together = B.resample(e, f, links, facts, None, jump, fert)
    monkeypatch.setattr(B, "LONG", 0)
    monkeypatch.setattr(B, "STEP_CELLS", 1)
    alone = B.resample(e, f, links, facts, None, jump, fert)
    assert (together[0] == alone[0]).all() and np.allclose(together[1], alone[1])


def test_a_long_pair_needs_no_table_of_all_cells():
    rng = np.random.default_rng(2)
    words, facts = _facts(rng)
    e, f = _texts(rng, words, [4000]), _texts(rng, words, [4000])
    tracemalloc.start()
    B.resample(e, f, B.diagonal(e[2], f[2]), facts, None, True, True)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 60e6  # 4,000 x 4,000 scores are 128 MB


def test_short_sources_with_long_targets_are_not_padded_without_bound():
    n_e, n_f = np.ones(5000, np.int64), np.full(5000, 3)
    n_f[7] = 5000
    chunks = list(B._chunks(n_e, n_f))
    assert sorted(np.concatenate(chunks)) == list(range(5000)) and max(len(c) * n_f[c].max() for c in chunks) <= B.PADDED


def test_counts_held_by_tasks_and_joined_give_the_same_costs(spark, monkeypatch):
    rows = [(i, f"a{i % 3} b{i % 5} c{i % 7}", f"x{i % 3} y{i % 5} z{i % 7}" if i % 4 else "z1 z1") for i in range(40)]
    df = spark.createDataFrame(rows, "pair_id long, src string, tgt string")
    costs = lambda: {r["pair_id"]: r["align_cost"] for r in A.align_both(df, df, 2).collect()}
    held = costs()
    monkeypatch.setattr(A, "HELD_LINKS", 0)
    joined = costs()
    assert held.keys() == joined.keys() == set(range(40)) and all(abs(held[k] - joined[k]) < 1e-9 for k in held)


def test_alignment_figure_fits_no_other_models(spark, monkeypatch):
    def extract(*_, **__):
        raise AssertionError("all features")

    monkeypatch.setattr(M, "extract_features", extract)
    found = M.align_figure(spark, "/root/testdata/sf0.001", "A").collect()
    assert sum(r["n"] for r in found) == M.bitext(spark, "/root/testdata/sf0.001", "A").filter("corpus = 'crawl'").count()
