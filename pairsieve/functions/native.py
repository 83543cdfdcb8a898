"""Features and clean-up rules as Catalyst expressions: one projection, no shuffle, no Python."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairsieve.spec import PairSpec

TERMINAL = r"\.\.\.|[.?!]"
MARKUP = r"</?[A-Za-z][^>]*>"


def tokens(c: Column) -> Column:
    return F.filter(F.split(c, " "), lambda w: w != "")  # one blank needs no regular expression; empty words go anyway


#: A run of letters, marks and digits, or one other character that is not a blank.
WORD = r"[\p{L}\p{M}\p{N}]+|[^\s\p{L}\p{M}\p{N}]"


def words(c: Column, lower: bool = True) -> Column:
    """Words and punctuation marks of a text, each mark by itself."""
    return F.regexp_extract_all(F.lower(c) if lower else c, F.lit(WORD), F.lit(0))


def cut_words(c: Column, length: int = 10) -> Column:
    """Words and marks of at most ``length`` characters: bounds the vocabulary of the aligner."""
    return F.transform(words(c), lambda w: F.substring(w, 1, length))


def n_tokens(c: Column) -> Column:
    return F.size(tokens(c))


def char_score(c: Column, ranges: str) -> Column:
    """Share of characters of ``ranges`` among those that are neither blank nor punctuation; 0 if there are none."""
    seen = F.regexp_replace(c, r"[\s\p{P}]", "")
    hits = F.length(F.regexp_replace(seen, f"[^{ranges}]", ""))
    return F.when(F.length(seen) == 0, F.lit(0.0)).otherwise(hits / F.length(seen))


def term_punct(src: Column, tgt: Column, extra: str = "") -> Column:
    """Penalty, at most 0, for unequal numbers of terminal marks and for more than one on a side."""
    marks = F.lit(TERMINAL if not extra else TERMINAL.replace("[.?!]", f"[.?!{extra}]"))
    a, b = F.regexp_count(src, marks), F.regexp_count(tgt, marks)
    raw = F.abs(a - b) + F.greatest(a - 1, F.lit(0)) + F.greatest(b - 1, F.lit(0))
    return F.lit(0.0) - F.log(raw + F.lit(1.0))


def digits(c: Column, native: str = "") -> Column:
    """Digits 1-9 of a text in order; native digits count as such, zeros are left out."""
    plain = F.translate(c, native, "0123456789") if native else c
    return F.regexp_replace(plain, "[^1-9]", "")


def numerals(c: Column, native: str = "") -> Column:
    """Numbers of a text in order, without their zeros; numbers of zeros only disappear."""
    plain = F.translate(c, native, "0123456789") if native else c
    return F.filter(F.transform(F.regexp_extract_all(plain, F.lit("[0-9]+"), F.lit(0)), lambda n: F.replace(n, F.lit("0"), F.lit(""))), lambda n: n != "")


def length_bound(x: Column, y: Column) -> Column:
    """Upper bound of the matching ratio from lengths alone."""
    total = F.length(x) + F.length(y)
    return F.when(total == 0, F.lit(1.0)).otherwise(2.0 * F.least(F.length(x), F.length(y)) / total)


def multiset_bound(x: Column, y: Column) -> Column:
    """Upper bound of the matching ratio from the counts of each digit."""
    count = lambda c, d: F.length(c) - F.length(F.replace(c, F.lit(d), F.lit("")))
    total = F.length(x) + F.length(y)
    both = sum((F.least(count(x, d), count(y, d)) for d in "123456789"), F.lit(0))
    return F.when(total == 0, F.lit(1.0)).otherwise(2.0 * both / total)


def has_markup(c: Column) -> Column:
    return c.rlike(MARKUP)


def corpus_ok(src: Column, tgt: Column, min_tokens: int = 1, max_tokens: int = 100, max_ratio: float = 9) -> Column:
    a, b = n_tokens(src), n_tokens(tgt)
    sized = a.between(min_tokens, max_tokens) & b.between(min_tokens, max_tokens) & (F.greatest(a, b) <= max_ratio * F.least(a, b))
    return (sized & ~has_markup(src) & ~has_markup(tgt)).cast("int")


def len_ratio(src: Column, tgt: Column) -> Column:
    a, b = F.length(src), F.length(tgt)
    return F.when(F.greatest(a, b) == 0, F.lit(0.0)).otherwise(F.least(a, b) / F.greatest(a, b))


def seed_rules(src: Column, tgt: Column, spec: PairSpec, max_ratio: float = 3, max_words: int = 100, max_word: int = 40, unit: str = "word") -> dict[str, Column]:
    """The six clean-up rules; true: the pair passes."""
    size = n_tokens if unit == "word" else F.length
    a, b = size(src), size(tgt)
    outside = F.regexp_replace(tgt, rf"[{spec.foreign}\s\p{{P}}{spec.extra_allowed}]", "")
    return {
        "len_ratio_ok": F.greatest(a, b) <= max_ratio * F.least(a, b),
        "max_words_ok": (n_tokens(src) <= max_words) & (n_tokens(tgt) <= max_words),
        "max_word_len_ok": ~src.rlike(rf"\S{{{max_word},}}") & ~tgt.rlike(rf"\S{{{max_word},}}"),
        "no_markup": ~has_markup(src) & ~has_markup(tgt),
        "foreign_only": outside == "",
        "no_foreign_in_en": ~src.rlike(f"[{spec.foreign}]"),
    }


def clean_seed(df: DataFrame, spec: PairSpec, mode: str = "filter", **kw) -> DataFrame:
    """Flags of all rules in one projection, ``drop_mask`` (a bit for each rule failed), and the pairs kept."""
    rules = seed_rules(F.col("src"), F.col("tgt"), spec, **kw)
    mask = sum((F.when(F.coalesce(c, F.lit(False)), 0).otherwise(1 << i) for i, c in enumerate(rules.values())), F.lit(0))
    flagged = df.withColumns({**{k: F.coalesce(c, F.lit(False)) for k, c in rules.items()}, "drop_mask": mask})
    return flagged if mode == "flag" else flagged.filter("drop_mask = 0")


def native_features(df: DataFrame, spec: PairSpec) -> DataFrame:
    """All features without a model, in one projection, and the English word count for budgets."""
    s, t = F.col("src"), F.col("tgt")
    return df.withColumns(
        {
            "char_en": char_score(s, spec.english),
            "char_fg": char_score(t, spec.foreign),
            "term_punct": term_punct(s, t),
            "digits_src": digits(s, spec.native_digits),
            "digits_tgt": digits(t, spec.native_digits),
            "corpus_ok": corpus_ok(s, t),
            "len_ratio": len_ratio(s, t),
            "src_words": n_tokens(s).cast("long"),
        }
    )


# Fixed coefficients of the native score, so that it can be checked without a fit.
WEIGHTS = {"bias": -6.0, "char_en": 2.0, "char_fg": 4.0, "term_punct": 1.5, "corpus_ok": 2.0, "len_ratio": 1.0}


def linear_score(weights: dict[str, float] = WEIGHTS) -> Column:
    z = sum((F.col(k) * w for k, w in weights.items() if k != "bias"), F.lit(weights["bias"]))
    return 1 / (1 + F.exp(-z))


def product_score(p: Column, combine: str = "product") -> Column:
    """Probability x character factor x length ratio, without weights."""
    en, fg = F.col("char_en"), F.col("char_fg")
    factor = {"product": en * fg, "min": F.least(en, fg), "mean": (en + fg) / 2, "foreign": fg}[combine]
    return p * factor * F.col("len_ratio")
