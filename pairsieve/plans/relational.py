"""Relational operators over the scored pairs, each tied to a report of the method.

One SQL text serves both engines: Spark binds {feat} to the DataFrame of pairs, DuckDB to
its own rebuilt table.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from pairsieve.functions.native import tokens
from pairsieve.plans import duck as D
from pairsieve.plans.basic import features, query
from pairsieve.sources.bitext import table

SHARED = {
    "filter_predicates": "select pair_id, src_words from {feat} where corpus in ('crawl') and src_words between 5 and 12 and src like 'No %' and tgt is not null and kind <> 4",
    "dedup_pairs": "select src, tgt, count(*) as copies from {feat} group by src, tgt having count(*) > 1",
    "untranslated_copies": "select pair_id from {feat} where src = tgt",
    "retention_cube": "select corpus, kind, count(*) as pairs, sum(is_parallel) as parallel from {feat} group by cube (corpus, kind)",
    "retention_rollup": "select corpus, kind, count(*) as pairs, sum(src_words) as words from {feat} group by rollup (corpus, kind)",
    "retention_grouping_sets": "select corpus, kind, is_parallel, count(*) as pairs from {feat} group by grouping sets ((corpus, kind), (is_parallel), ())",
    "feature_moments": "select corpus, round(avg(term_punct), 6) as mean, round(stddev_samp(term_punct), 6) as sd, round(var_pop(len_ratio), 6) as var_len, round(max(char_fg), 6) as hi from {feat} group by corpus",
    "feature_corr": "select round(corr(char_fg, len_ratio), 6) as c1, round(covar_samp(term_punct, len_ratio), 6) as c2 from {feat}",
    "vocab_size": "select corpus, count(distinct src) as sources, count(distinct tgt) as targets from {feat} group by corpus",
    "rank_scores": "select pair_id, row_number() over (partition by corpus, kind order by score desc, pair_id) as rn, rank() over (partition by corpus, kind order by score desc) as rk, dense_rank() over (partition by corpus, kind order by score desc) as dr, round(percent_rank() over (partition by corpus, kind order by score), 6) as pr, round(cume_dist() over (partition by corpus, kind order by score), 6) as cd from {feat}",
    "ntile_scores": "select pair_id, ntile(10) over (partition by corpus, kind order by score desc, pair_id) as tile from {feat}",
    "lead_misaligned": "select pair_id, lag(pair_id) over w as before, lead(pair_id, 2) over w as after, first_value(pair_id) over w as head from {feat} window w as (partition by kind order by pair_id)",
    "budget_running_words": "select pair_id, sum(src_words) over (partition by corpus, kind order by score desc, pair_id rows between unbounded preceding and current row) as upto, sum(src_words) over (partition by corpus, kind order by score desc, pair_id rows between 2 preceding and 2 following) as near from {feat}",
    "topk_per_kind": "select pair_id, kind, score from (select *, row_number() over (partition by kind order by score desc, pair_id) as rn from {feat}) x where rn <= 5",
    "union_corpora": "select pair_id, score from {feat} where corpus = 'seed' union all select pair_id, score from {feat} where corpus = 'crawl' and kind = 0",
    "intersect_runs": "select pair_id from {feat} where score > 0.9 intersect select pair_id from {feat} where len_ratio > 0.9",
    "except_runs": "select pair_id from {feat} where score > 0.9 except select pair_id from {feat} where len_ratio > 0.9",
    "join_full_scores": "select coalesce(a.kind, b.kind) as kind, a.n as seed_pairs, b.n as crawl_pairs from (select kind, count(*) as n from {feat} where corpus = 'seed' group by kind) a full outer join (select kind, count(*) as n from {feat} where corpus = 'crawl' group by kind) b on a.kind = b.kind",
    "join_semi_selected": "select pair_id from {feat} f where exists (select 1 from {feat} g where g.pair_id = f.pair_id and g.score > 0.95)",
    "join_anti_rejected": "select pair_id from {feat} f where not exists (select 1 from {feat} g where g.pair_id = f.pair_id and g.score <= 0.95)",
    "theta_rules": "select r.feature, count(*) as failing from {feat} f join (values ('term_punct', -2.0), ('char_fg', 0.0), ('len_ratio', 0.5)) as r(feature, cutoff) on case r.feature when 'term_punct' then f.term_punct when 'char_fg' then f.char_fg else f.len_ratio end <= r.cutoff group by r.feature",
    "range_score_bins": "select b.lo, count(*) as pairs from {feat} f join (select cast(i as double) / 10 as lo, cast(i as double) / 10 + 0.1 as hi, i from (values (0), (1), (2), (3), (4), (5), (6), (7), (8), (9)) as v(i)) b on b.i = cast(least(9, floor(f.score * 10)) as int) group by b.lo",
    "string_features": "select pair_id, length(src) as n, upper(substring(src, 1, 3)) as head, reverse(src) as back, md5(src) as digest, ascii(src) as code, trim(replace(src, ' ', '')) as packed from {feat} where kind = 8",
    "null_handling": "select pair_id, coalesce(nullif(kind, 0), -1) as k, case when nullif(is_parallel, 0) is null then 'noise' else 'parallel' end as truth from {feat}",
    "scores_unpivot": "select kind, 'char_fg' as feature, round(avg(char_fg), 6) as value from {feat} group by kind union all select kind, 'len_ratio' as feature, round(avg(len_ratio), 6) as value from {feat} group by kind",
    "mean_sd_runs": "select round(avg(m), 6) as mean, round(stddev_samp(m), 6) as sd from (select kind, avg(score) as m from {feat} group by kind) x",
    "run_overlap": "select count(*) as both_runs, sum(a.is_parallel) as parallel from (select pair_id, is_parallel from {feat} where score >= 0.9) a join (select pair_id from {feat} where score * len_ratio >= 0.9) b on a.pair_id = b.pair_id",
    "sql_scored_view": "with v as (select pair_id, corpus, score * char_fg * len_ratio as final from {feat}) select corpus, count(*) as pairs from v where final > (select avg(final) from v) group by corpus",
}

for _name, _text in SHARED.items():
    query(_name, f"{D.pairs_of('A')}, q as ({_text.format(feat='feat')}) select * from q")(lambda s, d, text=_text: s.sql(text, feat=features(s, d)))


query("join_left_labels", "select d.doc_id, l.quality from documents d left join labels l on d.doc_id = l.doc_id")(lambda s, d: table(s, d, "documents").select("doc_id").join(table(s, d, "labels").select("doc_id", "quality"), "doc_id", "left"))
query("feature_percentiles", f"{D.pairs_of('A')} select corpus, round(quantile_cont(term_punct, 0.5), 6) as p50, round(quantile_cont(len_ratio, 0.9), 6) as p90 from feat group by corpus")(
    lambda s, d: features(s, d).groupBy("corpus").agg(F.round(F.percentile("term_punct", 0.5), 6).alias("p50"), F.round(F.percentile("len_ratio", 0.9), 6).alias("p90"))
)
query("token_ngrams", f"{D.pairs_of('A')}, t as (select list_filter(string_split(lower(src), ' '), lambda w: w <> '') as ws from feat where corpus = 'seed'), g as (select unnest(list_transform(generate_series(1, len(ws) - 1), lambda i: ws[i] || ' ' || ws[i + 1])) as g from t where len(ws) > 1) select g, count(*) as c from g group by g")(
    lambda s, d: features(s, d).filter("corpus = 'seed'").select(tokens(F.lower("src")).alias("ws")).filter("size(ws) > 1").select(F.explode(F.expr("zip_with(slice(ws, 1, size(ws) - 1), slice(ws, 2, size(ws) - 1), (a, b) -> concat(a, ' ', b))")).alias("g")).groupBy("g").agg(F.count("*").alias("c"))
)
query("feature_map_json", f"{D.pairs_of('A')} select pair_id, '{{\"kind\":' || kind || ',\"words\":' || src_words || '}}' as j from feat")(lambda s, d: features(s, d).select("pair_id", F.to_json(F.struct("kind", F.col("src_words").alias("words"))).alias("j")))
query("events_props_json", "select event_type, count(*) as n, sum(cast(json_extract_string(props, '$.k') as bigint))::bigint as k from events group by event_type")(
    lambda s, d: table(s, d, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.sum(F.get_json_object("props", "$.k").cast("long")).alias("k"))
)
query("events_tumbling", "select date_trunc('day', ts) as day, count(*) as n, round(avg(value), 6) as mean from events group by 1")(lambda s, d: table(s, d, "events").groupBy(F.date_trunc("day", "ts").cast("timestamp_ntz").alias("day")).agg(F.count("*").alias("n"), F.round(F.avg("value"), 6).alias("mean")))
query("events_sliding", "select date_trunc('hour', ts) - to_hours(h::int) as start_, count(*) as n from events, range(0, 6) as r(h) group by 1")(
    lambda s, d: table(s, d, "events").groupBy(F.window(F.col("ts").cast("timestamp"), "6 hours", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start_"), "n")
)
query("events_session", "select user_id, min(ts) as start_, count(*) as n from (select *, sum(brk) over (partition by user_id order by ts, event_id) as sid from (select *, case when ts - lag(ts) over (partition by user_id order by ts, event_id) < interval 30 minute then 0 else 1 end as brk from events)) group by user_id, sid")(
    lambda s, d: table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp")).groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.min("ts").cast("timestamp_ntz").alias("start_"), F.count("*").alias("n")).select("user_id", "start_", "n")
)
query("events_dedup", "select user_id, event_type, min(ts) as first_ts from events group by all")(lambda s, d: table(s, d, "events").groupBy("user_id", "event_type").agg(F.min("ts").alias("first_ts")))
query("events_interval", "select count(*) as pairs from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts between a.ts and a.ts + interval 10 minute")(
    lambda s, d: table(s, d, "events").filter("event_type = 'click'").select("user_id", F.col("ts").alias("t1")).join(table(s, d, "events").filter("event_type = 'purchase'").select("user_id", F.col("ts").alias("t2")), "user_id").filter("t2 between t1 and t1 + interval 10 minutes").agg(F.count("*").alias("pairs"))
)
query("asof_model_version", "select event_id, last_value(case when event_type = 'purchase' then event_id end ignore nulls) over (partition by user_id order by ts, event_id rows between unbounded preceding and current row) as version from events")(
    lambda s, d: table(s, d, "events").select("event_id", F.expr("last(if(event_type = 'purchase', event_id, null), true) over (partition by user_id order by ts, event_id rows between unbounded preceding and current row)").alias("version"))
)
