"""Tokens, lexical translation by EM, language identification by character and byte grams."""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from pairsieve.functions.native import tokens
from pairsieve.llm.common import map_arrow
from pairsieve.llm.vectors import text_batches
from pairsieve.operators import lexblocks as B
from pairsieve.operators.storage import dropped, few, written


def cut_tokens(c: Column, length: int = 10, lower: bool = True) -> Column:
    """Words of at most ``length`` characters: bounds the vocabulary."""
    return F.transform(tokens(F.lower(c) if lower else c), lambda w: F.substring(w, 1, length))


def cooccurrences(df: DataFrame, length: int = 10, cut=cut_tokens) -> DataFrame:
    """pair_id, j, f, n, i, e: each target word with each source word of its pair, their places, and the number of source words."""
    t = df.select("pair_id", cut(F.col("src"), length).alias("es"), F.posexplode(cut(F.col("tgt"), length)).alias("j", "f"))
    return t.select("pair_id", "j", "f", F.size("es").alias("n"), F.posexplode("es").alias("i", "e"))


def best_links(pairs: DataFrame, t: DataFrame) -> DataFrame:
    """pair_id, i, j: of each target word the source word that it is most likely of, the first of equals."""
    at = pairs.join(t, ["e", "f"])
    return at.groupBy("pair_id", "j").agg(F.min(F.struct((-F.round("t", 8)).alias("o"), "i")).alias("b")).select("pair_id", F.col("b.i").alias("i"), "j")


def em_round(pairs: DataFrame, t: DataFrame | None) -> DataFrame:
    """One round of EM of the lexical table: e, f, t(f|e).  Without ``t`` all translations start alike."""
    if t is None:  # equal shares need no sum over the pair, so its rows are summed where they are
        each = pairs.withColumn("w", 1.0 / F.col("n"))
    else:
        each = pairs.join(t, ["e", "f"]).withColumn("w", F.col("t") / F.sum("t").over(W.partitionBy("pair_id", "j")))
    counts = each.groupBy("e", "f").agg(F.sum("w").alias("c"))
    total = counts.groupBy("e").agg(F.sum("c").alias("total"))
    return counts.join(total, "e").select("e", "f", (F.col("c") / F.col("total")).alias("t"))


def ibm1(df: DataFrame, rounds: int = 3, length: int = 10) -> DataFrame:
    """e, f, t(f|e), learnt in tasks by blocks of target words; repeated pair ids need the joins."""
    df = written(df.select("pair_id", "src", "tgt"), "seed")
    if not B.repeated(df):
        return B.Lexicon(df, lower_tokens, length).table(rounds)
    pairs, t = written(cooccurrences(df, length).select("pair_id", "j", "f", "n", "e"), "pairs"), None
    for _ in range(rounds):
        t = em_round(pairs, t)
    return t


def lower_tokens(c: Column) -> Column:
    return tokens(F.lower(c))


def first_links(df: DataFrame, length: int = 10, split=lower_tokens) -> DataFrame:
    """pair_id, i, j: :func:`best_links` by the table of one round on ``df`` itself (written, without repeated pair ids)."""
    return B.Lexicon(df, split, length).links()


def align_cost(df: DataFrame, t: DataFrame, floor: float = 1e-6, length: int = 10) -> DataFrame:
    """pair_id, align_cost: mean over target words of -log of the best link."""
    best = cooccurrences(df, length).join(t, ["e", "f"], "left").groupBy("pair_id", "j").agg(F.max(F.coalesce("t", F.lit(floor))).alias("m"))
    return best.groupBy("pair_id").agg(F.avg(-F.log(F.greatest("m", F.lit(floor)))).alias("align_cost"))


def align_costs(seed: DataFrame, dfs: list[DataFrame], rounds: int = 2, floor: float = 1e-6, length: int = 10) -> list[DataFrame]:
    """:func:`align_cost` of each of ``dfs`` under :func:`ibm1` of ``seed``, without the table as a whole.  Of ``dfs``, written tables are deleted."""
    seed, *dfs = [x if hasattr(x, "_pairsieve_path") else written(x.select("pair_id", "src", "tgt"), "texts") for x in (seed, *dfs)]
    if any(B.repeated(x) for x in (seed, *dfs)):
        t = written(ibm1(seed, rounds, length), "lexical")
        return [align_cost(x, t, floor, length) for x in dfs]
    learnt = B.Lexicon(seed, lower_tokens, length)
    return [learnt.costs(x, rounds, floor) for x in dfs]


def char_grams(df: DataFrame, text: str, n: int = 3) -> DataFrame:
    """``df`` exploded to ``g``: n-grams of the characters, a blank added at both ends; linear in the text's length."""
    cut = df.withColumn("__c", F.filter(F.split(F.concat(F.lit(" "), F.lower(F.col(text)), F.lit(" ")), ""), lambda c: c != ""))
    grams = F.expr(f"transform(sequence(1, greatest(1, size(__c) - {n - 1})), i -> concat({', '.join(f'coalesce(try_element_at(__c, i + {k}), {chr(39)}{chr(39)})' for k in range(n))}))")
    return cut.withColumn("g", F.explode(grams)).drop("__c")


def _padded(text: Column) -> Column:
    return F.concat(F.lit(" "), F.lower(text), F.lit(" ")).alias("text")


def gram_codes(texts: pa.Array, n: int = 3) -> tuple[np.ndarray, np.ndarray]:
    """Code and owner of each character n-gram of the (padded) texts, n at most 3: 21 bits a character, 0 where a text is too short; a null has one gram of nothing."""
    size = pc.fill_null(pc.utf8_length(texts), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    chars = np.frombuffer("".join(x for x in texts.to_pylist() if x).encode("utf-32-le"), np.uint32).astype(np.int64) + 1
    chars = np.append(chars, np.zeros(n, np.int64))
    grams = np.maximum(1, size - n + 1)
    owner = np.repeat(np.arange(len(size)), grams)
    within = np.arange(len(owner)) - np.repeat(np.cumsum(grams) - grams, grams)
    at, left = (np.cumsum(size) - size)[owner] + within, size[owner] - within
    codes = np.zeros(len(owner), np.int64)
    for k in range(n):
        codes = (codes << 21) | np.where(left > k, chars[np.minimum(at + k, len(chars) - 1)], 0)
    return codes, owner


def gram_code(gram: str, n: int = 3) -> int:
    code = 0
    for k in range(n):
        code = (code << 21) | (ord(gram[k]) + 1 if k < len(gram) else 0)
    return code


def gram_text(code: int, n: int = 3) -> str:
    return "".join(chr(c - 1) for k in reversed(range(n)) if (c := (code >> (21 * k)) & (2**21 - 1)))


def _merged(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    u, at = np.unique(np.concatenate([p[0] for p in parts]), return_inverse=True)
    return u, np.bincount(at, np.concatenate([p[1] for p in parts]), len(u)).astype(np.int64)


def _count_grams(it: Iterator[pa.RecordBatch], n: int, held_at_most: int = 1_000_000) -> Iterator[pa.RecordBatch]:
    """lang, g, c of what a task reads; a gram may come more than once."""
    held: dict[str | None, list[tuple[np.ndarray, np.ndarray]]] = {}

    def rows() -> Iterator[pa.RecordBatch]:
        for lang, parts in held.items():
            u, c = _merged(parts)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(u), pa.string()), pa.array([gram_text(x, n) for x in u.tolist()], pa.string()), pa.array(c, pa.int64())], names=["lang", "g", "c"])

    for b in text_batches(it):
        codes, owner = gram_codes(b.column("text"), n)
        names = b.column("lang").to_pylist()
        known = {x: i for i, x in enumerate(dict.fromkeys(names))}
        of = np.array([known[x] for x in names], np.int64)[owner]
        for lang, i in known.items():
            held.setdefault(lang, []).append(np.unique(codes[of == i], return_counts=True))
        if sum(len(u) for parts in held.values() for u, _ in parts) > held_at_most:
            held = {lang: [_merged(parts)] for lang, parts in held.items()}
            if sum(len(parts[0][0]) for parts in held.values()) > held_at_most // 2:
                yield from rows()
                held = {}
    yield from rows()


def char_gram_counts(df: DataFrame, n: int = 3) -> DataFrame:
    """lang, g, c of the grams of :func:`char_grams`; counted in the tasks that read the texts."""
    each = map_arrow(df.select(F.col("lang").cast("string").alias("lang"), _padded(F.col("text"))), partial(_count_grams, n=n), "lang string, g string, c long")
    return each.groupBy("lang", "g").agg(F.sum("c").alias("c"))


def _sum_grams(it: Iterator[pa.RecordBatch], codes: np.ndarray, lp: np.ndarray, n: int) -> Iterator[pa.RecordBatch]:
    """key, m and a sum a language of each text that has a known gram."""
    for b in text_batches(it):
        mine, owner = gram_codes(b.column("text"), n)
        at = np.minimum(np.searchsorted(codes, mine), len(codes) - 1)
        hit = codes[at] == mine
        at, owner = at[hit], owner[hit]
        m = np.bincount(owner, minlength=b.num_rows)
        some = np.flatnonzero(m)
        sums = [pa.array(np.bincount(owner, lp[at, i], b.num_rows)[some]) for i in range(lp.shape[1])]
        yield pa.RecordBatch.from_arrays([b.column("key").take(pa.array(some)), pa.array(m[some], pa.int64()), *sums], names=["key", "m", *[f"s{i}" for i in range(lp.shape[1])]])


def train_char_language(df: DataFrame, text: str, lang: str, n: int = 3) -> DataFrame:
    """lang, g, lp: add-half smoothed log probabilities."""
    c = written(char_gram_counts(df.select(F.col(lang).alias("lang"), F.col(text).alias("text")), n), "char_counts")
    vocabulary = c.select("g").distinct().agg(F.count("*").alias("v"))
    total = c.groupBy("lang").agg(F.sum("c").alias("total"))
    langs = total.crossJoin(F.broadcast(vocabulary))  # one row
    grams = c.select("g").distinct().join(F.broadcast(langs))  # few languages
    return grams.join(c, ["lang", "g"], "left").select("lang", "g", F.log((F.coalesce("c", F.lit(0)) + 0.5) / (F.col("total") + 0.5 * F.col("v"))).alias("lp"))


def detect_char_language(df: DataFrame, key: str, text: str, model: DataFrame, n: int = 3, kappa: float = 10.0) -> DataFrame:
    """key, lang_pred, reliability (0-100) from the margin of the best over the second language."""
    best = _language_sums(df.select(key, text), key, model, text, n)
    margin = F.expr("r[0].s - coalesce(get(r, 1).s, r[0].s)")
    return best.select(key, F.expr("r[0].lang").alias("lang_pred"), F.round(100 * (1 - F.exp(-margin / F.col("m") * kappa)), 4).alias("reliability"))


#: Grams of a model that each task may hold (8 bytes, and 8 a language).
HELD_GRAMS = 1_000_000


def _language_sums(texts: DataFrame, key: str, model: DataFrame, text: str, n: int = 3, of_bytes: bool = False) -> DataFrame:
    """key, m, r: known grams of a text, and its languages with their sums of log probabilities, the best first.

    The model has a row a gram (of ``n`` characters, or of up to ``n`` bytes) and a column a language.  Grams are
    looked up in arrays unless the model is too large; else a gram meets one row of it.
    Either way the grams of a text are summed in the task that cut it, and only sums are shuffled.
    """
    langs = sorted(x[0] for x in model.select("lang").distinct().collect() if x[0] is not None)  # few
    wide = written(model.groupBy("g").agg(*[F.max(F.when(F.col("lang") == x, F.col("lp"))).alias(f"lp{i}") for i, x in enumerate(langs)]), "grams")
    size = wide.limit(HELD_GRAMS + 1).count()
    if n <= (4 if of_bytes else 3) and langs and 0 < size <= HELD_GRAMS:
        held = wide.toArrow()
        codes = np.array([byte_code(g) if of_bytes else gram_code(g, n) for g in held.column("g").to_pylist()], np.int64)
        order = np.argsort(codes)
        lp = np.stack([held.column(f"lp{i}").to_numpy() for i in range(len(langs))], axis=1)[order]
        kind = texts.select(key).schema[0].dataType.simpleString()
        run = partial(_sum_bytes, codes=codes[order], lp=lp, longest=n) if of_bytes else partial(_sum_grams, codes=codes[order], lp=lp, n=n)
        whole = F.lower(F.col(text)).alias("text") if of_bytes else _padded(F.col(text))
        sums = map_arrow(texts.select(F.col(key).alias("key"), whole), run, f"key {kind}, m long, " + ", ".join(f"s{i} double" for i in range(len(langs))))
        s = sums.groupBy(F.col("key").alias(key)).agg(F.sum("m").alias("m"), *[F.sum(f"s{i}").alias(f"s{i}") for i in range(len(langs))])
    else:
        each = byte_grams(texts, text, n) if of_bytes else char_grams(texts, text, n)
        s = each.join(few(wide), "g").groupBy(key).agg(F.count("*").alias("m"), *[F.sum(f"lp{i}").alias(f"s{i}") for i in range(len(langs))])
    each = F.array(*[F.struct((-F.round(f"s{i}", 9)).alias("o"), F.lit(x).alias("lang"), F.col(f"s{i}").alias("s")) for i, x in enumerate(langs)])
    return s.select(key, "m", F.sort_array(each).alias("r"))


def byte_grams(df: DataFrame, text: str, longest: int = 4, once: bool = False) -> DataFrame:
    """``df`` exploded to ``g``: the byte n-grams of the lower-cased text, of 1 to ``longest`` bytes, in hexadecimal (``once``: each different one); linear in the text's length."""
    cut = df.withColumn("__b", F.regexp_extract_all(F.hex(F.encode(F.lower(F.col(text)), "UTF-8")), F.lit(".."), F.lit(0)))
    gram = lambda k: f"concat({', '.join(f'get(__b, i + {x})' for x in range(k))})"
    runs = [f"transform(if(size(__b) >= {k}, sequence(0, size(__b) - {k}), cast(array() as array<int>)), i -> {gram(k)})" for k in range(1, longest + 1)]
    all_ = F.expr(f"concat({', '.join(runs)})")
    return cut.withColumn("g", F.explode(F.array_distinct(all_) if once else all_)).drop("__b")


#: Bits of a byte gram's code: its bytes, and above them their number.
_CODE = 35
#: Bytes of text whose grams (some 60 bytes each on the way) a task has at hand at once.
BYTES = 1 << 19


def byte_codes(texts: pa.Array, longest: int = 4) -> tuple[np.ndarray, np.ndarray]:
    """Code and owner of each byte n-gram of 1 to ``longest`` (at most four) bytes of the texts, none of them null."""
    off = np.frombuffer(texts.buffers()[1], np.int64 if pa.types.is_large_string(texts.type) else np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    size = np.diff(off)
    data = np.frombuffer(texts.buffers()[2] or b"", np.uint8)[off[0] : off[-1]].astype(np.int64)
    owner = np.repeat(np.arange(len(size)), size)
    left = np.repeat(off[1:] - off[0], size) - np.arange(len(data))
    at, value, codes, owners = np.arange(len(data)), np.zeros(len(data), np.int64), [], []
    for k in range(1, longest + 1):
        keep = left[at] >= k
        at, value = at[keep], value[keep]
        value = (value << 8) | data[at + k - 1]
        codes.append(value | (k << 32))
        owners.append(owner[at])
    return np.concatenate(codes), np.concatenate(owners)


def byte_code(gram: str) -> int:
    """Code of a byte n-gram in hexadecimal."""
    return ((len(gram) // 2) << 32) | int(gram, 16)


def _runs(x: np.ndarray) -> np.ndarray:
    """Where the runs of equal values of the sorted ``x`` begin."""
    return np.flatnonzero(np.append(True, x[1:] != x[:-1])) if len(x) else np.empty(0, np.int64)


def _by_code(code: np.ndarray, *counts: np.ndarray) -> tuple[np.ndarray, ...]:
    order = np.argsort(code)
    code = code[order]
    first = _runs(code)
    return (code[first], *(np.add.reduceat(c[order], first) if len(first) else c for c in counts))


def _texts_and_times(codes: np.ndarray, owner: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Different codes, how many texts have each, and how often it occurs."""
    keys = (owner << _CODE) | codes
    keys.sort()
    first = _runs(keys)
    return _by_code(keys[first] & ((1 << _CODE) - 1), np.ones(len(first), np.int64), np.diff(np.append(first, len(keys))))


def _count_bytes(it: Iterator[pa.RecordBatch], longest: int, held_at_most: int = 1_500_000) -> Iterator[pa.RecordBatch]:
    """lang, g, c, n of what a task reads; a gram may come more than once."""
    held: dict[str | None, list[tuple[np.ndarray, ...]]] = {}

    def merge() -> int:
        for lang, parts in held.items():
            held[lang] = [_by_code(*(np.concatenate(x) for x in zip(*parts, strict=True)))]
        return sum(len(parts[0][0]) for parts in held.values())

    def rows() -> Iterator[pa.RecordBatch]:
        merge()
        for lang, ((g, c, n),) in held.items():
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(g), pa.string()), pa.array(g), pa.array(c), pa.array(n)], names=["lang", "g", "c", "n"])

    for b in text_batches(it, size=BYTES):
        codes, owner = byte_codes(b.column("text"), longest)
        names = b.column("lang").to_pylist()
        known = {x: i for i, x in enumerate(dict.fromkeys(names))}
        of = np.array([known[x] for x in names], np.int64)[owner]
        for lang, i in known.items():
            mine = of == i if len(known) > 1 else slice(None)
            held.setdefault(lang, []).append(_texts_and_times(codes[mine], owner[mine]))
        if sum(len(p[0]) for parts in held.values() for p in parts) > held_at_most and merge() > held_at_most // 2:
            yield from rows()
            held = {}
    yield from rows()


def byte_gram_counts(df: DataFrame, text: str, lang: str, longest: int = 4) -> DataFrame:
    """lang, g (hexadecimal), c, n: texts of a language that hold the gram of :func:`byte_grams`, and its occurrences; counted in the tasks that read the texts."""
    docs = df.filter(F.col(text).isNotNull() & F.col(lang).isNotNull()).select(F.col(lang).cast("string").alias("lang"), F.lower(F.col(text)).alias("text"))
    each = map_arrow(docs, partial(_count_bytes, longest=longest), "lang string, g long, c long, n long").groupBy("lang", "g").agg(F.sum("c").alias("c"), F.sum("n").alias("n"))
    return each.select("lang", F.expr("lpad(hex(g & 4294967295), cast(shiftright(g, 32) * 2 as int), '0')").alias("g"), "c", "n")


def information_gain(df: DataFrame, text: str, lang: str, longest: int = 4, counts: DataFrame | None = None) -> DataFrame:
    """g, gain: how much knowing whether a text holds the gram tells about its language (in nats); rows without either do not count.

    ``counts``: the written :func:`byte_gram_counts` of ``df``, if they are at hand.
    """
    sizes = {r["lang"]: r["size"] for r in df.filter(F.col(text).isNotNull() & F.col(lang).isNotNull()).groupBy(F.col(lang).cast("string").alias("lang")).agg(F.count("*").alias("size")).collect()}  # few languages
    counts = written(byte_gram_counts(df, text, lang, longest), "held") if counts is None else counts
    total = sum(sizes.values())
    both = counts.groupBy("g").agg(F.sum("c").alias("all"), *[F.coalesce(F.sum(F.when(F.col("lang") == x, F.col("c"))), F.lit(0)).alias(f"c{i}") for i, x in enumerate(sizes)])
    part = lambda n, m, size: f"if({n} > 0, {n} / {total} * ln({n} * {total} / (({m}) * {size})), 0.0)"
    gain = [f"{part(f'c{i}', 'all', size)} + {part(f'({size} - c{i})', f'({total} - all)', size)}" for i, size in enumerate(sizes.values())]
    return both.select("g", F.expr(" + ".join(gain) or "0.0").alias("gain"))


def train_byte_language(df: DataFrame, text: str, lang: str, longest: int = 4, top: int = 4000) -> DataFrame:
    """lang, g, lp of the second detector: multinomial, over the ``top`` byte grams by information gain."""
    counts = written(byte_gram_counts(df, text, lang, longest), "held")
    kept = F.broadcast(information_gain(df, text, lang, longest, counts).orderBy(F.desc(F.round("gain", 9)), "g").limit(top).select("g"))  # ``top`` rows
    c = written(counts.join(kept, "g").select("lang", "g", F.col("n").alias("c")), "byte_counts")
    dropped(counts)
    total = c.groupBy("lang").agg(F.sum("c").alias("total"))
    grams = c.select("g").distinct()
    full = grams.join(F.broadcast(total)).join(c, ["lang", "g"], "left")  # few languages
    return full.select("lang", "g", F.log((F.coalesce("c", F.lit(0)) + 1) / (F.col("total") + grams.count())).alias("lp"))


def _sum_bytes(it: Iterator[pa.RecordBatch], codes: np.ndarray, lp: np.ndarray, longest: int) -> Iterator[pa.RecordBatch]:
    """key, m and a sum a language of each text that has a known gram."""
    seen, odd, shift = np.zeros(1 << 22, bool), np.uint64(0x9E3779B97F4A7C15), np.uint64(42)
    seen[(codes.view(np.uint64) * odd) >> shift] = True
    for b in text_batches(it, size=BYTES):
        mine, owner = byte_codes(b.column("text"), longest)
        some = seen[(mine.view(np.uint64) * odd) >> shift]
        mine, owner = mine[some], owner[some]
        at = np.minimum(np.searchsorted(codes, mine), len(codes) - 1)
        hit = codes[at] == mine
        at, owner = at[hit], owner[hit]
        m = np.bincount(owner, minlength=b.num_rows)
        some = np.flatnonzero(m)
        sums = [pa.array(np.bincount(owner, lp[at, i], b.num_rows)[some]) for i in range(lp.shape[1])]
        yield pa.RecordBatch.from_arrays([b.column("key").take(pa.array(some)), pa.array(m[some], pa.int64()), *sums], names=["key", "m", *[f"s{i}" for i in range(lp.shape[1])]])


def detect_byte_language(df: DataFrame, key: str, text: str, model: DataFrame, longest: int = 4) -> DataFrame:
    """key, lang_pred, probability: the normalised probability of the best language."""
    best = _language_sums(df.select(key, text).filter(F.col(text).isNotNull()), key, model, text, longest, of_bytes=True)
    return best.select(key, F.expr("r[0].lang").alias("lang_pred"), F.round(1 / F.expr("aggregate(r, 0D, (a, x) -> a + exp(x.s - r[0].s))"), 4).alias("probability"))


def gate(pred: Column, value: Column, expected: Column) -> Column:
    """The detector's value if its language is the expected one, else 0."""
    return F.when(pred == expected, value).otherwise(F.lit(0.0))
