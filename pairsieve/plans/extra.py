"""Queries of the sampled aligner, streams and files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.operators import aligner as A
from pairsieve.operators.storage import shared_path, written
from pairsieve.plans import duck as D
from pairsieve.plans.basic import query
from pairsieve.plans.learned import clean
from pairsieve.sources import files
from pairsieve.sources.bitext import bitext
from pairsieve.streaming import windows


@query("aligner_cost_A")
def _aligner(s: SparkSession, d: str) -> DataFrame:
    """Priors from the symmetrised links of the cleaned seed; one sweep in each direction over the crawled pairs."""
    seed = written(clean(s, d).select("pair_id", "src", "tgt"), "seed")
    return A.align_both(seed, bitext(s, d, "A").filter("corpus = 'crawl'")).withColumn("align_cost", F.round("align_cost", 6))


@query("alignment_error_A")
def _error(s: SparkSession, d: str) -> DataFrame:
    """Links are known: the derived target renders the source word by word."""
    seed = written(clean(s, d).filter("is_parallel = 1").select("pair_id", "src", "tgt"), "seed")
    rules = ["forward", "intersection", "union", "grow", "grow_final"]
    size = lambda c: F.sum(F.size(c))
    out = None
    for model in A.MODELS:
        state = A.train_links(seed, 3, model)
        gold = F.expr("transform(forward, (x, j) -> struct(j as i, j as j))")
        found = A.all_rules(A.links_of(state, "forward"), A.links_of(state, "backward", reverse=True)).join(state.select("pair_id", gold.alias("gold")), "pair_id")
        sums = found.agg(size("gold").alias("m"), *[x for r in rules for x in (size(F.array_intersect(r, "gold")).alias(f"{r}_hit"), size(r).alias(f"{r}_n"))])
        each = F.array(*[F.struct(F.lit(r).alias("rule"), F.col(f"{r}_hit").alias("hit"), F.col(f"{r}_n").alias("n"), "m") for r in rules])
        row = A.error_rates(written(sums, "sums").select(F.inline(each)), "rule").select("precision_", "recall_", "error_rate", F.lit(model).alias("model"), "rule")
        out = row if out is None else out.unionByName(row)
    return out


@query("stream_daily_windows", "select start, n, kept from (select date_trunc('day', ts) as start, count(*) as n, count(*) filter (where value > 50) as kept from events group by 1) where start + interval 1 day <= (select max(ts) - interval 1 hour from events)")
def _daily(s: SparkSession, d: str) -> DataFrame:
    out = windows.run_available(windows.keep_rate(windows.arrivals(s, f"{d}/events.parquet"), F.col("value") > 50), "daily")
    return out.withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("stream_scores_stateless", "select event_id, user_id, round(ln(1 + abs(value)), 6) as score from events")
def _stateless(s: SparkSession, d: str) -> DataFrame:
    scored = windows.arrivals(s, f"{d}/events.parquet").select("event_id", "user_id", F.round(F.log(1 + F.abs("value")), 6).alias("score"))
    return windows.run_available(scored, "scores")


_seed = f"with {D.sentences()}, {D.bitext('A')} select pair_id, src, tgt from bitext where corpus = 'seed'"


@query("scan_bitext_tsv", _seed)
def _tsv(s: SparkSession, d: str) -> DataFrame:
    path = shared_path(s, "tsv")
    files.write_tsv(bitext(s, d, "A").filter("corpus = 'seed'"), path)
    return files.read_tsv(s, path)


@query("scan_json_roundtrip", _seed)
def _json(s: SparkSession, d: str) -> DataFrame:
    path = shared_path(s, "json")
    files.write_json(bitext(s, d, "A").filter("corpus = 'seed'").select("pair_id", "src", "tgt"), path)
    return files.read_json(s, path)


@query("scan_partition_pruned", _seed)
def _partitioned(s: SparkSession, d: str) -> DataFrame:
    path = shared_path(s, "parts")
    files.write_partitioned(bitext(s, d, "A"), path)
    return s.read.parquet(path).filter("lang_pair = 'A' and corpus = 'seed'").select("pair_id", "src", "tgt")
