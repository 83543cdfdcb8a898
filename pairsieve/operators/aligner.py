"""Sampled word alignment with lexical, jump and fertility terms; priors; symmetrisation; alignment error.

Counts are frozen during a sweep and summed anew after it, so all pairs are resampled at once.
Up to HELD_LINKS rows of lexical counts (and HELD_WORDS of fertilities) go to every task as arrays by the
hashes of words; beyond, what a pair needs of them is joined to it (at most |src| x |tgt| rows a pair).
Draws are keyed by (seed, pair_id, sweep): the partitioning does not change the result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import partial, reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.functions.native import cut_words
from pairsieve.llm.common import map_arrow
from pairsieve.operators import gibbs as B
from pairsieve.operators.gibbs import FERTILITIES, JUMPS
from pairsieve.operators.storage import dropped, few, written

MODELS = {"lexical": (False, False), "jump": (True, False), "fertility": (True, True)}
STATE = "pair_id long, es array<string>, fs array<string>, links array<int>, score double"


@dataclass(frozen=True)
class Priors:
    """lexical (e, f, c), fertility (e, k, c), jump (d, c); NULL is the empty word."""

    lexical: DataFrame
    fertility: DataFrame
    jump: DataFrame


def start(df: DataFrame, length: int = 10, reverse: bool = False) -> DataFrame:
    """Tokens and diagonal links (1-based source place of each target word)."""
    a, b = ("tgt", "src") if reverse else ("src", "tgt")
    t = df.select("pair_id", cut_words(F.col(a), length).alias("es"), cut_words(F.col(b), length).alias("fs")).filter("size(es) > 0 and size(fs) > 0")
    return t.withColumns({"links": F.expr("transform(fs, (f, j) -> cast(least(size(es), floor(j * size(es) / size(fs)) + 1) as int))"), "score": F.lit(0.0)})


def estimate_priors(state: DataFrame) -> Priors:
    """Counts of links, one shuffle each."""
    linked = state.select(F.explode(F.expr("transform(fs, (f, j) -> struct(if(links[j] = 0, '', es[links[j] - 1]) as e, f))")).alias("x")).groupBy("x.e", "x.f").agg(F.count("*").alias("c"))
    fert = state.select(F.explode(F.expr(f"transform(es, (e, i) -> struct(e, least(size(filter(links, a -> a = i + 1)), {FERTILITIES}) as k))")).alias("x")).groupBy("x.e", "x.k").agg(F.count("*").alias("c"))
    steps = f"transform(filter(sequence(0, size(links) - 1), j -> j > 0 and links[j] > 0 and links[j - 1] > 0), j -> greatest(-{JUMPS}, least({JUMPS}, links[j] - links[j - 1])))"
    jump = state.select(F.explode(F.expr(steps)).alias("d")).groupBy("d").agg(F.count("*").alias("c"))
    return Priors(linked, fert, jump)


def symmetrised_priors(df: DataFrame, links: DataFrame, length: int = 10) -> tuple[Priors, Priors]:
    """Priors of both directions from the symmetrised ``links`` (0-based i, j) of the pairs of ``df``.

    A word that several words are linked to counts with each of them; one without a link counts with
    the empty word; its fertility is the number of its links; a jump leads from the mean place
    of the links of a word to that of the next linked word.
    """
    t = start(df, length).select("pair_id", "es", "fs").join(links, "pair_id")
    return _one_way(t, "es", "fs", "i", "j"), _one_way(t, "fs", "es", "j", "i")


def _one_way(t: DataFrame, es: str, fs: str, i: str, j: str) -> Priors:
    at = F.expr(f"transform(sequence(0, size({fs}) - 1), k -> transform(filter(links, x -> x.{j} = k), x -> x.{i}))")
    rows = t.withColumn("to", at)
    each = F.expr(f"flatten(transform({fs}, (f, k) -> if(size(to[k]) = 0, array(struct('' as e, f as f)), transform(to[k], i -> struct({es}[i] as e, f as f)))))")
    lexical = rows.select(F.explode(each).alias("x")).groupBy("x.e", "x.f").agg(F.count("*").alias("c"))
    fert = F.expr(f"transform({es}, (e, k) -> struct(e as e, least(size(filter(links, x -> x.{i} = k)), {FERTILITIES}) as k))")
    fertility = t.select(F.explode(fert).alias("x")).groupBy("x.e", "x.k").agg(F.count("*").alias("c"))
    mean = "transform(filter(to, x -> size(x) > 0), x -> floor(aggregate(x, 0D, (a, b) -> a + b) / size(x)))"
    steps = rows.withColumn("m", F.expr(mean)).select(F.explode(F.expr(f"transform(filter(sequence(0, size(m) - 1), k -> k > 0 and size(m) > 1), k -> cast(greatest(-{JUMPS}, least({JUMPS}, m[k] - m[k - 1])) as int))")).alias("d"))
    return Priors(lexical, fertility, steps.groupBy("d").agg(F.count("*").alias("c")))


def save_priors(priors: Priors, path: str) -> None:
    """One folder a table, to align later data with them."""
    for name in ("lexical", "fertility", "jump"):
        getattr(priors, name).write.parquet(f"{path}/{name}")


def load_priors(spark: SparkSession, path: str) -> Priors:
    return Priors(*[spark.read.parquet(f"{path}/{name}") for name in ("lexical", "fertility", "jump")])


def train_both(seed: DataFrame, sweeps: int = 3, rule: str = "grow_final", model: str = "fertility", **kw) -> tuple[Priors, Priors]:
    """Priors of both directions, from the symmetrised links of the cleaned seed corpus."""
    (fw, _), (bw, _) = train(seed, sweeps, model, **kw), train(seed, sweeps, model, reverse=True, **kw)
    links = written(symmetrise(links_of(fw), links_of(bw, reverse=True), rule), "links")
    return tuple(Priors(*[written(t, "priors") for t in (p.lexical, p.fertility, p.jump)]) for p in symmetrised_priors(seed, links))


def _joined(state: DataFrame, priors: Priors) -> DataFrame:
    """Each pair with its own part of the counts, as flat arrays by place: lexical (li, lj, lc) and, a row a source place, totals and fertilities."""
    cells = state.select("pair_id", F.posexplode(F.concat(F.array(F.lit("")), "es")).alias("i", "e"), "fs").select("pair_id", "i", "e", F.posexplode("fs").alias("j", "f"))
    # the empty word is in every pair: its rows are a table of their own, so that no task gets all pairs for it
    null = priors.lexical.filter("e = ''").select("f", "c")
    named = cells.filter("i > 0").join(priors.lexical, ["e", "f"]).select("pair_id", "i", "j", "c")
    alone = cells.filter("i = 0").join(few(null), "f").select("pair_id", "i", "j", "c")
    lex = named.unionByName(alone).groupBy("pair_id").agg(F.collect_list(F.struct("i", "j", "c")).alias("x"))
    lex = lex.select("pair_id", F.col("x.i").alias("li"), F.col("x.j").alias("lj"), F.expr("transform(x, y -> cast(y.c as double))").alias("lc"))
    of = priors.lexical.groupBy("e").agg(F.sum("c").alias("total"))
    classes = [F.sum(F.when(F.col("k") == k, F.col("c")).otherwise(0)).alias(f"k{k}") for k in range(FERTILITIES + 1)]
    known = few(written(of.join(priors.fertility.groupBy("e").agg(*classes), "e", "full"), "facts"))  # a row a word: broadcast unless the vocabulary is very large
    places = state.select("pair_id", F.posexplode(F.concat(F.array(F.lit("")), "es")).alias("i", "e")).join(known, "e")
    values = F.array(*[F.coalesce(F.col(c).cast("double"), F.lit(0.0)) for c in ("total", *[f"k{k}" for k in range(FERTILITIES + 1)])])
    facts = places.groupBy("pair_id").agg(F.collect_list(F.struct("i", values.alias("v"))).alias("y"))
    facts = facts.select("pair_id", F.col("y.i").alias("pi"), F.flatten("y.v").alias("pv"))
    return state.join(lex, "pair_id", "left").join(facts, "pair_id", "left")


#: Rows of lexical counts and different words that each task may hold, by direction (16 and 56 bytes each, and 16 MB).
HELD_LINKS, HELD_WORDS = 3_000_000, 1_000_000


def _hashes(words: str) -> Column:
    return F.transform(words, lambda w: F.xxhash64(w))


def _jumps(priors: Priors) -> np.ndarray:
    return B.log_jumps({r["d"]: r["c"] for r in priors.jump.collect()})  # at most 2 * JUMPS + 1 rows


def _facts(priors: Priors, alpha: float) -> B.Facts | None:
    """The counts for tasks to hold; None: there are too many."""
    parts = [priors.lexical.select(F.lit(0).alias("kind"), F.xxhash64("e").alias("a"), F.xxhash64("f").alias("b"), "c"), priors.fertility.select(F.lit(1), F.xxhash64("e"), F.col("k").cast("long"), "c"), priors.jump.select(F.lit(2), F.col("d").cast("long"), F.lit(0).cast("long"), "c")]
    return _held(reduce(DataFrame.unionByName, [x.toDF("kind", "a", "b", "c") for x in parts]), alpha)[0]


def _held(counts: DataFrame, alpha: float, directions: int = 1) -> list[B.Facts | None]:
    """The counts (kind, a, b, c) of each direction as arrays; None: there are too many."""
    counts = written(counts, "counts")
    out = []
    for d in range(directions):
        mine = counts.filter(F.col("kind").between(3 * d, 3 * d + 2)).withColumn("kind", F.col("kind") - 3 * d)
        n = mine.agg(F.count_if(F.col("kind") == 0).alias("links"), F.count_if(F.col("kind") == 1).alias("words")).first()
        if n["links"] > HELD_LINKS or n["words"] > HELD_WORDS:
            out.append(None)
            continue
        kind, a, b, c = (x.to_numpy() for x in mine.select("kind", "a", "b", "c").toArrow().columns)
        lex, fert, jump = (np.flatnonzero(kind == k) for k in range(3))
        words = np.union1d(a[lex], a[fert])
        own = np.zeros((len(words), FERTILITIES + 2))
        np.add.at(own[:, 0], np.searchsorted(words, a[lex]), c[lex])
        np.add.at(own, (np.searchsorted(words, a[fert]), b[fert] + 1), c[fert])
        out.append(B.Facts(a[lex], b[lex], c[lex].astype(float), words, own, B.log_jumps(dict(zip(a[jump].tolist(), c[jump].tolist(), strict=True))), alpha))
    dropped(counts)
    return out


TWO_WAY = "pair_id long, eh array<bigint>, fh array<bigint>, forward array<int>, backward array<int>"


def _hashed(df: DataFrame) -> DataFrame:
    """pair_id and hashes of the words of both sides, of pairs with words on both."""
    t = df.select("pair_id", cut_words(F.col("src")).alias("es"), cut_words(F.col("tgt")).alias("fs")).filter("size(es) > 0 and size(fs) > 0")
    return t.select("pair_id", _hashes("es").alias("eh"), _hashes("fs").alias("fh"))


def _counted(it: Iterator[pa.RecordBatch], rule: str | None) -> Iterator[pa.RecordBatch]:
    """kind, a, b, c of both directions (kinds from 3 on: backward), of their own links or of the symmetrised ones."""
    for b in it:
        e, f = B.listed(b.column("eh")), B.listed(b.column("fh"))
        p, i, j = B.flat_links(B.listed(b.column("forward"))[0], f[2])
        q, k, m = B.flat_links(B.listed(b.column("backward"))[0], e[2])  # target and source places
        if rule is not None:
            p, i, j = _symmetric((p, i, j), (q, m, k), rule)
            q, k, m = p, j, i
        kinds = B.link_counts(e, f, p, i, j, rule is None) + B.link_counts(f, e, q, k, m, rule is None)
        for kind, pair in enumerate(kinds):
            x, y, c = B.summed(*pair)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(c), kind), pa.int32()), pa.array(x, pa.int64()), pa.array(y, pa.int64()), pa.array(c, pa.int64())], names=["kind", "a", "b", "c"])


def _symmetric(one: tuple, other: tuple, rule: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """pair, i and j of the links of both directions by ``rule``."""
    code = [(p << 42) | (i << 21) | j for p, i, j in (one, other)]
    both = np.intersect1d(*code)
    if rule in ("grow", "grow_final"):
        open_ = np.unique(np.setxor1d(*code) >> 42)  # elsewhere the directions agree
        done = both[~np.isin(both >> 42, open_)]
        sides = [np.sort(c) for c in code]
        ends = [(np.searchsorted(c, open_ << 42), np.searchsorted(c, (open_ + 1) << 42)) for c in sides]
        grown = [done]
        low = (1 << 21) - 1
        for x, p in enumerate(open_.tolist()):
            links = [{((v >> 21) & low, v & low) for v in c[a[x] : z[x]].tolist()} for c, (a, z) in zip(sides, ends, strict=True)]
            grown.append(np.array([(p << 42) | (i << 21) | j for i, j in grow(*links, rule == "grow_final")], np.int64))
        code_ = np.concatenate(grown)
    else:
        code_ = both if rule == "intersection" else np.union1d(*code)
    return code_ >> 42, (code_ >> 21) & ((1 << 21) - 1), code_ & ((1 << 21) - 1)


def _two_way(it: Iterator[pa.RecordBatch], facts: list[B.Facts], use_jump: bool, use_fert: bool, seed: int, number: int, draw: bool) -> Iterator[pa.RecordBatch]:
    for b in B.gathered(it):
        keys = B.pair_keys(b.column("pair_id").to_numpy(), seed, number) if draw else None
        e, f = B.listed(b.column("eh")), B.listed(b.column("fh"))
        new = []
        for known, one, other, name in ((facts[0], e, f, "forward"), (facts[1], f, e, "backward")):
            links, first, n = B.listed(b.column(name))
            new.append(pa.ListArray.from_arrays(pa.array(np.append(first, len(links)), pa.int32()), pa.array(B.resample(one, other, links, known, keys, use_jump, use_fert)[0], pa.int32())))
        yield pa.RecordBatch.from_arrays([b.column("pair_id"), b.column("eh"), b.column("fh"), *new], names=["pair_id", "eh", "fh", "forward", "backward"])


def _two_way_counts(state: DataFrame, rule: str | None = None) -> DataFrame:
    return map_arrow(state, partial(_counted, rule=rule), "kind int, a long, b long, c long").groupBy("kind", "a", "b").agg(F.sum("c").alias("c"))


def train_two_ways(seed: DataFrame, sweeps: int = 3, model: str = "fertility", alpha: float = 0.01, number: int = 1) -> DataFrame | None:
    """State of both directions after training, words as hashes; None: the counts are too many for tasks to hold."""
    diagonal = lambda a, b: F.expr(f"transform({b}, (f, j) -> cast(least(size({a}), floor(j * size({a}) / size({b})) + 1) as int))")
    state = written(_hashed(seed).withColumns({"forward": diagonal("eh", "fh"), "backward": diagonal("fh", "eh")}), "state")
    for i in range(sweeps):
        facts = _held(_two_way_counts(state), alpha, 2)
        if None in facts:
            return None
        run = partial(_two_way, facts=facts, use_jump=MODELS[model][0], use_fert=MODELS[model][1], seed=number, number=i, draw=i + 1 < sweeps)
        old, state = state, written(map_arrow(state, run, TWO_WAY), "state")
        dropped(old)
    return state


def train_links(seed: DataFrame, sweeps: int = 3, model: str = "fertility", alpha: float = 0.01) -> DataFrame:
    """pair_id, forward, backward: links of both directions after training."""
    state = train_two_ways(seed, sweeps, model, alpha)
    if state is None:
        (fw, _), (bw, _) = train(seed, sweeps, model, alpha=alpha), train(seed, sweeps, model, reverse=True, alpha=alpha)
        state = fw.select("pair_id", F.col("links").alias("forward")).join(bw.select("pair_id", F.col("links").alias("backward")), "pair_id")
    return state.select("pair_id", "forward", "backward")


def align_both(seed: DataFrame, df: DataFrame, sweeps: int = 3, rule: str = "grow_final", model: str = "fertility", alpha: float = 0.01) -> DataFrame:
    """:func:`both_directions` of ``df`` with the priors of :func:`train_both`, which stay arrays where tasks can hold them."""
    state = train_two_ways(seed, sweeps, model, alpha)
    facts = [None] if state is None else _held(_two_way_counts(state, rule), alpha, 2)
    if None in facts:
        return both_directions(df, *train_both(seed, sweeps, rule, model, alpha=alpha), model, alpha)
    dropped(state)
    return _cost(df, *facts, model)


def _sweep_held(it: Iterator[pa.RecordBatch], facts: B.Facts, use_jump: bool, use_fert: bool, seed: int, number: int, draw: bool) -> Iterator[pa.RecordBatch]:
    for b in it:
        keys = B.pair_keys(b.column("pair_id").to_numpy(), seed, number) if draw else None
        links = B.listed(b.column("links"))[0]
        new, score = B.resample(B.listed(b.column("eh")), B.listed(b.column("fh")), links, facts, keys, use_jump, use_fert)
        off = b.column("links").offsets.to_numpy()
        listed = pa.ListArray.from_arrays(pa.array(off - off[0], pa.int32()), pa.array(new, pa.int32()))
        yield pa.RecordBatch.from_arrays([b.column("pair_id"), b.column("es"), b.column("fs"), listed, pa.array(score)], names=["pair_id", "es", "fs", "links", "score"])


def _sweep_joined(frames: Iterator[pd.DataFrame], jumps: np.ndarray, vocabulary: int, use_jump: bool, use_fert: bool, alpha: float, seed: int, number: int, draw: bool) -> Iterator[pd.DataFrame]:
    """Pairs with their own part of the counts, one by one."""
    lj = jumps if use_jump else None

    def one(pair_id, n_e: int, n_f: int, links, li, lj_, lc, pi, pv) -> tuple[np.ndarray, float]:
        own = np.zeros((n_e + 1, FERTILITIES + 2))
        if pi is not None:
            own[pi] = np.asarray(pv).reshape(-1, FERTILITIES + 2)
        cells = (np.asarray(li, np.int64), np.asarray(lj_, np.int64), np.log(np.asarray(lc, float) + alpha) - np.log(alpha)) if li is not None else (np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0))
        base, ks = np.log(alpha) - np.log(own[:, 0] + alpha * vocabulary), np.log(own[:, 1:] + 0.5)
        a, find = np.asarray(links, np.int64), B.by_given(*cells)
        if n_e >= B.LONG and not draw:
            return B.alone(n_f, a, base, ks, find, lj, use_fert)
        key = B.pair_keys(np.array([pair_id]), seed, number) if draw else None
        new, best = B.together(np.array([n_f]), a[None], base[None], ks[None], find, lj, use_fert, key)
        return new[0], float(best[0])

    for frame in frames:
        cols = [frame[c].tolist() for c in ("pair_id", "es", "fs", "links", "li", "lj", "lc", "pi", "pv")]
        new = [one(i, len(es), len(fs), *rest) for i, es, fs, *rest in zip(*cols, strict=True)]
        yield frame[["pair_id", "es", "fs"]].assign(links=[x[0].astype(np.int32) for x in new], score=[x[1] for x in new])


def sweep(state: DataFrame, priors: Priors, model: str = "fertility", alpha: float = 0.01, seed: int = 1, number: int = 0, draw: bool = True) -> DataFrame:
    """New links of all pairs against frozen counts; ``score``: sum of the best unnormalised log probabilities.

    A draw takes the largest of the log weights plus Gumbel noise, which is a draw in proportion to the weights.
    """
    facts = _facts(priors, alpha)
    if facts is not None:
        run = partial(_sweep_held, facts=facts, use_jump=MODELS[model][0], use_fert=MODELS[model][1], seed=seed, number=number, draw=draw)
        return written(map_arrow(state.select("pair_id", "es", "fs", "links", _hashes("es").alias("eh"), _hashes("fs").alias("fh")), run, STATE), "state")
    vocabulary = priors.lexical.select("f").distinct().count()
    run = partial(_sweep_joined, jumps=_jumps(priors), vocabulary=max(1, vocabulary), use_jump=MODELS[model][0], use_fert=MODELS[model][1], alpha=alpha, seed=seed, number=number, draw=draw)
    return written(_joined(state, priors).mapInPandas(run, STATE), "state")


def train(df: DataFrame, sweeps: int = 4, model: str = "fertility", reverse: bool = False, **kw) -> tuple[DataFrame, Priors]:
    """State and priors of the cleaned seed corpus; the last sweep takes the best links."""
    state = written(start(df, reverse=reverse), "state")
    for i in range(sweeps):
        frozen = estimate_priors(state)
        frozen = Priors(written(frozen.lexical, "lexical"), frozen.fertility, frozen.jump)
        state = sweep(state, frozen, model, number=i, draw=i + 1 < sweeps, **kw)
    return state, estimate_priors(state)


def apply_priors(df: DataFrame, priors: Priors, model: str = "fertility", reverse: bool = False, **kw) -> DataFrame:
    """Exactly one sweep over noisy pairs; their links do not change the counts."""
    return sweep(start(df, reverse=reverse), priors, model, draw=False, **kw)


def link_cost(state: DataFrame) -> DataFrame:
    """pair_id, align_cost: negated score per target word."""
    return state.select("pair_id", (-F.col("score") / F.size("fs")).alias("align_cost"))


def _both_held(it: Iterator[pa.RecordBatch], forward: B.Facts, backward: B.Facts, use_jump: bool, use_fert: bool) -> Iterator[pa.RecordBatch]:
    for b in B.gathered(it):
        e, f = B.listed(b.column("eh")), B.listed(b.column("fh"))
        cost = np.zeros(b.num_rows)
        for facts, one, other in ((forward, e, f), (backward, f, e)):
            cost -= B.resample(one, other, B.diagonal(one[2], other[2]), facts, None, use_jump, use_fert)[1] / other[2]
        yield pa.RecordBatch.from_arrays([b.column("pair_id"), pa.array(cost / 2)], names=["pair_id", "align_cost"])


def _cost(df: DataFrame, forward: B.Facts, backward: B.Facts, model: str) -> DataFrame:
    run = partial(_both_held, forward=forward, backward=backward, use_jump=MODELS[model][0], use_fert=MODELS[model][1])
    return map_arrow(_hashed(df), run, "pair_id long, align_cost double")


def both_directions(df: DataFrame, forward: Priors, backward: Priors, model: str = "fertility", alpha: float = 0.01) -> DataFrame:
    """pair_id, align_cost: mean cost of the two directions."""
    facts = [_facts(p, alpha) for p in (forward, backward)]
    if all(x is not None for x in facts):
        return _cost(df, *facts, model)
    a = link_cost(apply_priors(df, forward, model, alpha=alpha)).withColumnRenamed("align_cost", "a")
    b = link_cost(apply_priors(df, backward, model, reverse=True, alpha=alpha)).withColumnRenamed("align_cost", "b")
    return a.join(b, "pair_id").select("pair_id", ((F.col("a") + F.col("b")) / 2).alias("align_cost"))


def links_of(state: DataFrame, col: str = "links", reverse: bool = False) -> DataFrame:
    """pair_id, links: 0-based (i, j) of source and target words."""
    put = f"struct(j as i, {col}[j] - 1 as j)" if reverse else f"struct({col}[j] - 1 as i, j as j)"
    return state.select("pair_id", F.expr(f"transform(filter(sequence(0, size({col}) - 1), j -> {col}[j] > 0), j -> {put})").alias("links"))


def symmetrise(forward: DataFrame, backward: DataFrame, rule: str = "intersection") -> DataFrame:
    """pair_id, links of both directions by ``rule``: intersection, union, grow (the intersection, and links of
    the union that touch one already taken, also by a corner, while a word of theirs has none), grow_final (and
    then links of the union of which a word has none)."""
    both = forward.join(backward.withColumnRenamed("links", "back"), "pair_id")
    if rule in ("grow", "grow_final"):
        return map_arrow(both, partial(_grown, rules=(rule,)), f"pair_id long, {rule} {LINKS}").withColumnRenamed(rule, "links")
    merged = {"intersection": F.array_intersect, "union": F.array_union}[rule]("links", "back")
    return both.select("pair_id", merged.alias("links"))


def grow(one: set[tuple[int, int]], other: set[tuple[int, int]], final: bool) -> list[tuple[int, int]]:
    """Links grown from those that both directions have; in the order of source and target places."""
    taken, rest = set(one & other), sorted(one ^ other)
    if not rest:
        return sorted(taken)
    rows, cols = {i for i, _ in taken}, {j for _, j in taken}

    def add(i: int, j: int) -> None:
        taken.add((i, j))
        rows.add(i)
        cols.add(j)

    more = True
    while more:
        more = False
        for i, j in rest:
            if (i, j) not in taken and (i not in rows or j not in cols) and any((i + a, j + b) in taken for a in (-1, 0, 1) for b in (-1, 0, 1)):
                add(i, j)
                more = True
    if final:
        for side in (one, other):
            for i, j in sorted(side):
                if (i, j) not in taken and (i not in rows or j not in cols):
                    add(i, j)
    return sorted(taken)


LINKS = "array<struct<i:int,j:int>>"
_PLACES = 1 << 31


def _codes(col: pa.Array) -> tuple[list[int], list[int]]:
    """Links of all rows as numbers, and the ends of the rows."""
    x = col.flatten()
    i, j = (x.field(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in (0, 1))
    off = col.offsets.to_numpy()
    return (i * _PLACES + j).tolist(), (off - off[0]).tolist()


def _link_lists(rows: list[list[tuple[int, int]]]) -> pa.Array:
    flat = np.array([x for r in rows for x in r], np.int32).reshape(-1, 2)
    off = np.cumsum([0, *map(len, rows)])
    return pa.ListArray.from_arrays(pa.array(off, pa.int32()), pa.StructArray.from_arrays([pa.array(flat[:, 0]), pa.array(flat[:, 1])], ["i", "j"]))


def _grown(it: Iterator[pa.RecordBatch], rules: tuple[str, ...], keep: tuple[str, ...] = ()) -> Iterator[pa.RecordBatch]:
    for b in it:
        (one, a), (other, z) = _codes(b.column("links")), _codes(b.column("back"))
        sets = [(one[a[k] : a[k + 1]], other[z[k] : z[k + 1]]) for k in range(b.num_rows)]
        parted = [tuple({divmod(c, _PLACES) for c in x} for x in s) for s in sets]
        cols = [_link_lists([grow(*s, r == "grow_final") for s in parted]) for r in rules]
        yield pa.RecordBatch.from_arrays([b.column("pair_id"), *[b.column(c) for c in keep], *cols], names=["pair_id", *keep, *rules])


def all_rules(forward: DataFrame, backward: DataFrame) -> DataFrame:
    """pair_id and the links by each rule: forward, intersection, union, grow, grow_final."""
    both = forward.join(backward.withColumnRenamed("links", "back"), "pair_id")
    grown = map_arrow(both, partial(_grown, rules=("grow", "grow_final"), keep=("links", "back")), f"pair_id long, links {LINKS}, back {LINKS}, grow {LINKS}, grow_final {LINKS}")
    return grown.select("pair_id", F.col("links").alias("forward"), F.array_intersect("links", "back").alias("intersection"), F.array_union("links", "back").alias("union"), "grow", "grow_final")


def alignment_error(found: DataFrame, gold: DataFrame) -> DataFrame:
    """One row: precision, recall and error rate of links against known ones."""
    t = found.join(gold.withColumnRenamed("links", "gold"), "pair_id").agg(F.sum(F.size(F.array_intersect("links", "gold"))).alias("hit"), F.sum(F.size("links")).alias("n"), F.sum(F.size("gold")).alias("m"))
    return error_rates(t)


def error_rates(t: DataFrame, *by: str) -> DataFrame:
    """Precision, recall and error rate of the sums hit, n (found) and m (known)."""
    return t.select(*by, F.round(F.col("hit") / F.col("n"), 6).alias("precision_"), F.round(F.col("hit") / F.col("m"), 6).alias("recall_"), F.round(1 - 2 * F.col("hit") / (F.col("n") + F.col("m")), 6).alias("error_rate"))
