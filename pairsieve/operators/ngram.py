"""Subword segmentation, and n-gram models of variable order: grown, pruned, with back-off.

An n-gram is its tokens joined by blanks.  A model is a set of n-grams closed under leaving
out the first token.  Its counts are modified once for every order: an n-gram counts as often
as it occurs where the model has no longer n-gram that ends with it, and once for each
longer one.  So growing and pruning need no counts of their own, and a fixed order is the
special case of a set that holds everything.  All of it is joins and sums keyed by n-grams
or contexts; nothing but scalars and the merges of the segmentation go to the driver.
"""

from __future__ import annotations

import heapq
from array import array
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass
from functools import partial

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from pairsieve.functions.native import words
from pairsieve.llm.common import map_arrow
from pairsieve.operators.storage import dropped, few, written

BEGIN, END, WORD_END = "<s>", "</s>", "▁"


# --- subwords -----------------------------------------------------------------------------


def word_counts(df: DataFrame, col: str) -> DataFrame:
    return df.select(F.explode(words(F.col(col))).alias("word")).groupBy("word").agg(F.count("*").alias("c"))


def pair_counts(counts: DataFrame) -> DataFrame:
    """a, b, c: neighbouring symbols of the words, the last of which bears the mark of a word's end."""
    symbols = F.expr(f"transform(filter(split(word, ''), x -> x <> ''), (x, i) -> if(i = length(word) - 1, concat(x, '{WORD_END}'), x))")
    each = F.expr("transform(sequence(1, size(s) - 1), i -> struct(s[i - 1] as a, s[i] as b))")
    return counts.withColumn("s", symbols).filter("size(s) > 1").select(F.explode(each).alias("x"), "c").groupBy("x.a", "x.b").agg(F.sum("c").alias("c"))


def learn_merges(counts: DataFrame, merges: int = 37_000, least: int = 2, limit: int = 2_000_000) -> list[tuple[str, str]]:
    """Most frequent pair first, ties by the symbols.  The distinct words are held by one task, ``limit`` at most."""
    counts = written(counts.select("word", "c"), "words")
    if counts.count() > limit:
        raise ValueError(f"more than {limit} distinct words: cut words or raise limit")
    found = map_arrow(counts.repartition(1), partial(_learnt, merges=merges, least=least), "i int, a string, b string").toArrow()
    dropped(counts)
    return [(a, b) for _, a, b in sorted(zip(*(found.column(c).to_pylist() for c in ("i", "a", "b")), strict=True))]


def _learnt(it: Iterator[pa.RecordBatch], merges: int, least: int) -> Iterator[pa.RecordBatch]:
    pairs = merges_of(it, merges, least)
    yield pa.RecordBatch.from_arrays([pa.array(range(len(pairs)), pa.int32()), *[pa.array([p[k] for p in pairs], pa.string()) for k in (0, 1)]], names=["i", "a", "b"])


def merges_of(batches: Iterator[pa.RecordBatch], merges: int, least: int) -> list[tuple[str, str]]:
    """The merges of the words and counts of ``batches``."""
    weight: list[int] = []
    symbols: dict[str, str] = {}
    held: list[list[str]] = []
    for b in batches:
        weight += b.column("c").to_pylist()
        held += [[symbols.setdefault(x, x) for x in (*w[:-1], w[-1] + WORD_END)] for w in b.column("word").to_pylist()]
    count: Counter = Counter()
    where: dict[tuple[str, str], array] = defaultdict(lambda: array("i"))  # words that have or had the pair
    for k, w in enumerate(held):
        for p in zip(w, w[1:], strict=False):
            count[p] += weight[k]
            where[p].append(k)
    heap = [(-c, p) for p, c in count.items()]
    heapq.heapify(heap)
    out: list[tuple[str, str]] = []
    while heap and len(out) < merges:
        c, p = heapq.heappop(heap)
        if -c != count[p]:  # an older entry
            continue
        if -c < least:
            break
        out.append(p)
        changed = set()
        for k in set(where.pop(p)):
            old = held[k]
            new = merged(old, p)
            if len(new) == len(old):
                continue
            # pairs change from the symbol before the first merged one to the symbol after the last
            same = 0
            while old[same] == new[same]:
                same += 1
            tail = 0
            while tail < len(new) - same and old[-1 - tail] == new[-1 - tail]:
                tail += 1
            a, z = max(0, same - 1), max(0, tail - 1)
            before, after = old[a : len(old) - z], new[a : len(new) - z]
            for q in zip(before, before[1:], strict=False):
                count[q] -= weight[k]
                changed.add(q)
            for q in zip(after, after[1:], strict=False):
                count[q] += weight[k]
                where[q].append(k)
                changed.add(q)
            held[k] = new
        count[p] = 0
        for q in changed:
            if count[q] > 0:
                heapq.heappush(heap, (-count[q], q))
            else:
                del count[q]
    return out


def merged(symbols: list[str], pair: tuple[str, str]) -> list[str]:
    out, i = [], 0
    while i < len(symbols):
        if i + 1 < len(symbols) and (symbols[i], symbols[i + 1]) == pair:
            out.append(symbols[i] + symbols[i + 1])
            i += 2
        else:
            out.append(symbols[i])
            i += 1
    return out


def segment(word: str, rank: dict[tuple[str, str], int]) -> list[str]:
    s, none = [*word[:-1], word[-1] + WORD_END], 1 << 62
    ranks = [rank.get(p, none) for p in zip(s, s[1:], strict=False)]
    while ranks and (best := min(ranks)) < none:
        while best in ranks:  # each place of the pair, from the left; no new pair equals it
            i = ranks.index(best)
            s[i : i + 2] = [s[i] + s[i + 1]]
            del ranks[i]
            if i:
                ranks[i - 1] = rank.get((s[i - 1], s[i]), none)
            if i < len(ranks):
                ranks[i] = rank.get((s[i], s[i + 1]), none)
    return s


def subwords(df: DataFrame, key: str, col: str, merges: list[tuple[str, str]]) -> DataFrame:
    """key, t (subwords of ``col`` between sentence marks), n_words; a map, with a cache of words in each task."""
    rank = {p: i for i, p in enumerate(merges)}
    kind = dict(df.dtypes)[key]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        known: dict[str, list[str]] = {}
        for frame in frames:
            out = []
            for ws in frame["ws"]:
                t = [BEGIN]
                for w in ws if ws is not None else ():
                    if w not in known:
                        if len(known) > 500_000:
                            known.clear()
                        known[w] = segment(w, rank)
                    t += known[w]
                out.append([*t, END])
            yield pd.DataFrame({key: frame[key], "t": out, "n_words": [0 if ws is None else len(ws) for ws in frame["ws"]]})

    return df.select(key, words(F.col(col)).alias("ws")).mapInPandas(run, f"`{key}` {kind}, t array<string>, n_words int")


def marked_words(df: DataFrame, key: str, col: str) -> DataFrame:
    """key, t (words of ``col`` between sentence marks), n_words."""
    ws = F.filter(F.split(F.lower(F.col(col)), " +"), lambda w: w != "")
    return df.select(key, F.concat(F.array(F.lit(BEGIN)), ws, F.array(F.lit(END))).alias("t"), F.size(ws).alias("n_words"))


# --- counts -------------------------------------------------------------------------------


def _grams(n: int) -> Column:
    first = 1 if n == 1 else 0  # the mark of the beginning is only context
    return F.expr(f"if(size(t) >= {n + first}, transform(sequence({first}, size(t) - {n}), i -> slice(t, i + 1, {n})), cast(array() as array<array<string>>))")


def gram_counts(sentences: DataFrame, n: int) -> DataFrame:
    """g, ctx, w, suf, c of the n-grams: all, all but the last token, the last one, all but the first."""
    join = lambda c: F.array_join(c, " ")
    g = sentences.select(F.explode(_grams(n)).alias("a"))
    keyed = g.groupBy(join("a").alias("g")).agg(F.first("a").alias("a"), F.count("*").alias("c"))
    return keyed.select("g", join(F.slice("a", 1, n - 1)).alias("ctx") if n > 1 else F.lit("").alias("ctx"), F.element_at("a", -1).alias("w"), join(F.slice("a", 2, n - 1)).alias("suf") if n > 1 else F.lit("").alias("suf"), "c")


# --- estimation ---------------------------------------------------------------------------


@dataclass(frozen=True)
class Model:
    """grams (n, g, ctx, w, p), contexts (ctx, gamma), order, and the probability of a token not met before."""

    grams: DataFrame
    contexts: DataFrame
    order: int
    unknown: float


def _discount(counts: DataFrame, fixed: float | None) -> float:
    if fixed is not None:
        return fixed
    r = counts.agg(F.count_if(F.col("c") == 1).alias("one"), F.count_if(F.col("c") == 2).alias("two")).first()
    return r["one"] / (r["one"] + 2 * r["two"]) if r["one"] and r["two"] else 0.5


def modified(orders: list[DataFrame]) -> list[DataFrame]:
    """The counts of each order with what longer n-grams of the set explain taken off."""
    out = []
    for n, t in enumerate(orders):
        if n + 1 < len(orders):
            longer = orders[n + 1].groupBy(F.col("suf").alias("g")).agg(F.sum(F.col("c") - 1).alias("less"))
            t = t.join(longer, "g", "left").withColumn("c", F.col("c") - F.coalesce("less", F.lit(0))).drop("less")
        out.append(t)
    return out


def estimate(orders: list[DataFrame], discount: float | None = None) -> Model:
    """Interpolated probabilities of a set of n-grams, one table an order (the first: single tokens); all of them sum to one."""
    grams, contexts, lower, unknown = None, None, None, 0.0
    for n, t in enumerate(modified(orders), 1):
        t = written(t, f"modified{n}")
        d = _discount(t, discount)
        if n == 1:
            r = t.agg(F.sum("c").alias("c"), F.count("*").alias("v")).first()
            total, v = r["c"] or 1, r["v"]
            unknown = d * v / total / (v + 1) if v else 1.0
            p = t.select(F.lit(1).alias("n"), "g", "ctx", "w", ((F.col("c") - d) / total + unknown).alias("p"))
        else:
            sums = t.groupBy("ctx").agg(F.sum("c").alias("total"), F.count("*").alias("follow"))
            gammas = sums.select("ctx", (d * F.col("follow") / F.col("total")).alias("gamma"))
            p = t.join(sums, "ctx").join(lower.select(F.col("g").alias("suf"), F.col("p").alias("q")), "suf")
            p = p.select(F.lit(n).alias("n"), "g", "ctx", "w", ((F.col("c") - d) / F.col("total") + d * F.col("follow") / F.col("total") * F.col("q")).alias("p"))
            contexts = gammas if contexts is None else contexts.unionByName(gammas)
        lower = written(p, f"order{n}")
        grams = lower if grams is None else grams.unionByName(lower)
    if contexts is None:
        contexts = grams.limit(0).select("ctx", F.lit(1.0).alias("gamma"))
    return Model(grams, written(contexts, "contexts"), len(orders), unknown)


def fixed_order(sentences: DataFrame, n: int = 2, discount: float | None = None) -> Model:
    return estimate([written(gram_counts(sentences, k), "counts") for k in range(1, n + 1)], discount)


def grow(sentences: DataFrame, max_order: int = 20, price: float = 2.0, least: int = 2, discount: float = 0.75) -> list[DataFrame]:
    """Counts of the n-grams worth their place: from pairs on, the continuations of a context are
    taken together if they shorten the code of the training text by more than ``price`` nats each.
    Only contexts taken before (and seen ``least`` times) are continued, so later rounds get small."""
    sentences = written(sentences, "sentences")
    orders = [written(gram_counts(sentences, 1), "counts")]
    total, v = (orders[0].agg(F.sum("c"), F.count("*")).first()) if max_order > 0 else (0, 0)
    prob = written(orders[0].select("g", (F.col("c") / F.lit(float(total or 1))).alias("p")), "prob")
    taken = orders[0]
    for n in range(2, max_order + 1):
        begins = taken.select("g", "c") if n > 2 else taken.select("g", "c").unionByName(sentences.agg(F.lit(BEGIN).alias("g"), F.count("*").alias("c")))
        open_ = begins.filter(F.col("c") >= least).select(F.col("g").alias("ctx"))
        cand = gram_counts(sentences, n).join(few(open_), "ctx", "left_semi").join(prob.select(F.col("g").alias("suf"), F.col("p").alias("q")), "suf")
        w = W.partitionBy("ctx")
        new = cand.withColumns({"total": F.sum("c").over(w), "follow": F.count("*").over(w)})
        new = new.withColumn("p", (F.col("c") - discount) / F.col("total") + discount * F.col("follow") / F.col("total") * F.col("q"))
        gain = F.sum(F.col("c") * F.log(F.col("p") / F.col("q"))).over(w) - price * F.col("follow")
        kept = written(new.withColumn("gain", gain).filter("gain > 0").select("g", "ctx", "w", "suf", "c", "p"), "kept")
        if kept.isEmpty():
            break
        taken = kept.drop("p")
        orders.append(taken)
        prob = kept.select("g", "p")
    return orders


def prune(orders: list[DataFrame], eps: float = 0.002, discount: float | None = None) -> list[DataFrame]:
    """Without the n-grams whose loss lengthens the code of the training text by less than ``eps`` nats;
    from the longest on, and none that a longer one still needs.  What is taken away counts for the shorter ones again."""
    out = list(orders)
    model = estimate(orders, discount)
    for n in range(len(orders), 1, -1):
        p = model.grams.filter(F.col("n") == n).select("g", "p")
        q = model.grams.filter(F.col("n") == n - 1).select(F.col("g").alias("suf"), F.col("p").alias("q"))
        t = out[n - 1].join(p, "g").join(q, "suf").join(model.contexts, "ctx")
        # what an n-gram taken away leaves goes to the weight of its context
        without = (F.col("gamma") + F.col("p") - F.col("gamma") * F.col("q")) * F.col("q")
        keep = F.col("c") * (F.log("p") - F.log(without)) >= eps
        if n < len(out):
            needed = out[n].select(F.explode(F.array("ctx", "suf")).alias("g")).distinct().withColumn("needed", F.lit(True))
            t, keep = t.join(needed, "g", "left"), keep | F.col("needed").isNotNull()
        out[n - 1] = written(t.filter(keep).select("g", "ctx", "w", "suf", "c"), f"pruned{n}")
    while len(out) > 1 and out[-1].isEmpty():
        out.pop()
    return out


# --- scoring ------------------------------------------------------------------------------


def token_scores(sentences: DataFrame, key: str, model: Model) -> DataFrame:
    """key, i, logp of each token after the first: the longest n-gram known that ends with it, times the weights of the longer contexts."""
    at = F.expr(f"flatten(transform(sequence(1, size(t) - 1), i -> transform(sequence(1, least({model.order}, i + 1)), k -> struct(i as i, k as k, if(k = 1 and i = 0, '', array_join(slice(t, i - k + 2, k), ' ')) as g, array_join(slice(t, i - k + 2, k - 1), ' ') as ctx))))")
    each = sentences.select(key, F.explode(at).alias("x")).select(key, "x.i", "x.k", "x.g", "x.ctx")
    each = each.join(few(written(model.grams.select("g", "p"), "p")), "g", "left").join(few(model.contexts), "ctx", "left")
    by = each.groupBy(key, "i").agg(F.max(F.when(F.col("p").isNotNull(), F.struct("k", "p"))).alias("best"), F.collect_list(F.when(F.col("gamma").isNotNull(), F.struct("k", "gamma"))).alias("over"))
    back = F.expr("aggregate(filter(over, x -> x.k > coalesce(best.k, 0)), 0D, (a, x) -> a + ln(x.gamma))")
    return by.select(key, "i", (F.log(F.coalesce("best.p", F.lit(model.unknown))) + back).alias("logp"))


def entropy(sentences: DataFrame, key: str, model: Model, unit: str = "token", base: float = 10.0) -> DataFrame:
    """key, entropy: mean negative log probability a token, or (``unit`` word) a word, the end mark included."""
    import math

    sums = token_scores(sentences, key, model).groupBy(key).agg(F.sum("logp").alias("logp"), F.count("*").alias("n"))
    n = F.col("n") if unit == "token" else F.col("n_words") + 1
    return sums.join(sentences.select(key, "n_words"), key).select(key, (-F.col("logp") / n / math.log(base)).alias("entropy"))


def train_subword_model(df: DataFrame, col: str, merges: int = 37_000, max_order: int = 20, eps: float = 0.002, price: float = 2.0) -> tuple[list[tuple[str, str]], Model]:
    """The merges of one side and its grown and pruned model."""
    learnt = learn_merges(word_counts(df, col), merges)
    text = subwords(df, "pair_id", col, learnt)
    return learnt, estimate(prune(grow(text, max_order, price), eps))
