"""Secret scan with the ownership frequency of each candidate, by DataFrame functions only.

Base kinds: *assign* (a credential word, a colon or equals sign, a value), *access* (an
access-key prefix), *hex* (a long hexadecimal run).  The scan adds *provider* (tokens with
a service's own prefix), *jwt* (signed web tokens) and *pem* (private-key headers).  Each
candidate's value is hashed; over the corpus a hash is counted by distinct repositories
and owners.  A value held by ``copied_owners`` owners or more is a widely copied example;
one that a single owner holds, mixed enough and not a placeholder, looks live.

Places are code points, ends exclusive.  Edge cases: null text is empty (no span); null
owner or repository counts as one owner of its own; repeated rows keep their spans
each; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.llm.common import materialise

# Kinds in order, with their patterns, the group of the value and a cheap test that a text may have one.
KINDS = {
    "assign": (r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 12, r"(?i:password|passwd|secret|token|api_?key)"),
    "access": (r"AKIA[A-Z0-9]+", 0, 18, None),
    "hex": (r"[0-9a-f]{16,}", 0, 16, r"[0-9a-f]{16}"),
    "provider": (r"(?:gh[pousr]_[A-Za-z0-9]{30,}|xox[abprs]-[A-Za-z0-9-]{10,}|sk_live_[A-Za-z0-9]{16,}|AIza[A-Za-z0-9_-]{30,}|glpat-[A-Za-z0-9_-]{20,})", 0, 16, r"gh[pousr]_|xox[abprs]-|sk_live_|AIza|glpat-"),
    "jwt": (r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", 0, 24, None),
    "pem": (r"-----BEGIN [A-Z ]*PRIVATE KEY-----", 0, 20, None),
}
LITERAL = {"access": "AKIA", "jwt": "eyJ", "pem": "PRIVATE KEY-----"}
PLACEHOLDER = "(?i)example|sample|dummy|changeme|placeholder|your[_-]?|xxxx|0000|1234567|abcdefg"
SPAN = "array<struct<start:int,kind:int,end:int,value:string>>"


def _q(text: str) -> str:
    return "'" + text.replace("\\", "\\\\").replace("'", "\\'") + "'"


def _spans(kind: str) -> str:
    """SQL array of struct(start, kind, end, value) of one kind in ``text``."""
    pattern, group, least, test = KINDS[kind]
    p = _q(pattern)
    may = f"contains(text, {_q(LITERAL[kind])})" if kind in LITERAL else f"text rlike {_q(test)}"
    # places: lengths of the parts between matches and of the matches, summed up
    walk = (
        f"aggregate(zip_with(zip_with(split(text, {p}, -1), regexp_extract_all(text, {p}, 0), (a, b) -> struct(a as part, b as m)), regexp_extract_all(text, {p}, {group}), (y, v) -> struct(y.part as part, y.m as m, v as v)), "
        f"cast(struct(0 as at, array() as out) as struct<at:int,out:{SPAN}>), "
        f"(s, x) -> struct(cast(s.at + length(coalesce(x.part, '')) + length(coalesce(x.m, '')) as int) as at, "
        f"if(length(x.v) >= {least}, concat(s.out, array(struct(cast(s.at + length(coalesce(x.part, '')) as int) as start, {list(KINDS).index(kind)} as kind, "
        f"cast(s.at + length(coalesce(x.part, '')) + length(x.m) as int) as end, x.v as value))), s.out) as out), s -> s.out)"
    )
    return f"if({may}, {walk}, cast(array() as {SPAN}))"


def _joined(spans: str) -> str:
    names = "array(" + ", ".join(map(_q, KINDS)) + ")"
    return f"array_join(transform(array_sort({spans}), s -> concat({names}[s.kind], ':', s.start, ':', s.end)), ',')"


def find_spans(docs: DataFrame, *carry: str) -> DataFrame:
    """doc_id, ``carry`` and ``found``: all spans of each whole text."""
    base = docs.select("doc_id", *carry, F.coalesce("text", F.lit("")).alias("text"))
    return base.select("doc_id", *carry, F.expr("concat(" + ", ".join(map(_spans, KINDS)) + ")").alias("found"))


def ownership(found: DataFrame, repository: str, owner: str) -> DataFrame:
    """hash, uses, repositories, owners, value: how widely each candidate value is spread."""
    each = found.filter("size(found) > 0").select(F.col(repository).cast("string").alias("repo"), F.col(owner).cast("string").alias("own"), F.explode("found").alias("s"))
    each = each.select(F.sha2("s.value", 256).alias("hash"), F.col("s.value").alias("value"), F.coalesce("repo", F.lit("\x00")).alias("repo"), F.coalesce("own", F.lit("\x00")).alias("own"))
    # counted by (hash, repository, owner) first, so that a value copied everywhere meets few rows
    once = each.groupBy("hash", "repo", "own").agg(F.count("*").alias("uses"), F.min("value").alias("value"))
    repos = once.groupBy("hash", "repo").agg(F.sum("uses").alias("uses"), F.min("value").alias("value")).groupBy("hash").agg(F.sum("uses").alias("uses"), F.count("*").alias("repositories"), F.min("value").alias("value"))
    owners = once.select("hash", "own").distinct().groupBy("hash").agg(F.count("*").alias("owners"))
    return repos.join(owners, "hash")


def verdicts(table: DataFrame, copied_owners: int = 3) -> DataFrame:
    """``table`` of :func:`ownership` with ``verdict``: copied, live, shared or weak."""
    v = F.col("value")
    mixed = v.rlike("[0-9]") & v.rlike("[A-Za-z]") & (F.length(v) >= 16) & (F.size(F.array_distinct(F.split(v, ""))) >= 8)
    return table.withColumn("verdict", F.when(F.col("owners") >= copied_owners, "copied").when((F.col("owners") == 1) & mixed & ~v.rlike(PLACEHOLDER), "live").when(F.col("owners") > 1, "shared").otherwise("weak"))


def scan(docs: DataFrame, repository: str = "source", owner: str = "source", copied_owners: int = 3) -> tuple[DataFrame, DataFrame]:
    """(doc_id, spans and counts of every row of ``docs``; the table of :func:`verdicts`)."""
    carry = list(dict.fromkeys([repository, owner]))
    found = materialise(find_spans(docs, *carry).withColumn("row", F.monotonically_increasing_id()), "spans")
    table = materialise(verdicts(ownership(found, repository, owner), copied_owners), "ownership")
    each = found.filter("size(found) > 0").select("row", F.explode("found").alias("s")).select("row", F.sha2("s.value", 256).alias("hash"))
    by_row = each.join(table.select("hash", "verdict"), "hash").groupBy("row").agg(F.count_if(F.col("verdict") == "live").alias("n_live"), F.count_if(F.col("verdict") == "copied").alias("n_copied"))
    of = lambda k: F.expr(f"cast(size(filter(found, s -> s.kind = {k})) as bigint)")
    out = found.join(by_row, "row", "left").select(
        "doc_id",
        of(0).alias("n_assign"),
        of(1).alias("n_access"),
        of(2).alias("n_hex"),
        F.sha2(F.expr(_joined("filter(found, s -> s.kind < 3)")), 256).alias("base_sha256"),
        F.expr(_joined("found")).alias("spans"),
        F.coalesce("n_live", F.lit(0)).alias("n_live"),
        F.coalesce("n_copied", F.lit(0)).alias("n_copied"),
    )
    return out, table
