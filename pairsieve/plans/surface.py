"""Queries of the user surface: SQL functions, table functions, aggregates, a data source, ML wrappers, join strategies, streams."""

from collections.abc import Iterator

import pandas as pd
from pyspark.ml import Pipeline, PipelineModel
from pyspark.ml.classification import LogisticRegression, RandomForestClassifier
from pyspark.ml.functions import array_to_vector, vector_to_array
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from pairsieve.functions import native as N
from pairsieve.functions.surface import PairFeatures, register
from pairsieve.operators.storage import shared_path, written
from pairsieve.plans import duck as D
from pairsieve.plans.basic import features, query
from pairsieve.sources import files
from pairsieve.sources.bitext import bitext, table
from pairsieve.sources.textpairs import TextPairs
from pairsieve.spec import PAIRS
from pairsieve.streaming import windows

_feat = D.pairs_of("A")


@query("sql_functions", f"{_feat} select pair_id, round(char_fg, 6) as a, round(term_punct, 6) as b, round(len_ratio, 6) as c, corpus_ok as d from feat")
def _functions(s: SparkSession, d: str) -> DataFrame:
    register(s, PAIRS["A"])
    return s.sql("select pair_id, round(char_score_foreign(tgt), 6) as a, round(term_punct(src, tgt), 6) as b, round(len_ratio(src, tgt), 6) as c, corpus_ok(src, tgt) as d from {b}", b=bitext(s, d, "A"))


@query("udtf_ngrams", f"{_feat}, t as (select list_filter(string_split(lower(src), ' '), lambda w: w <> '') as ws from feat where corpus = 'seed'), g as (select unnest(list_transform(generate_series(1, len(ws) - 1), lambda i: ws[i] || ' ' || ws[i + 1])) as g from t where len(ws) > 1) select g, count(*) as c from g group by g")
def _udtf(s: SparkSession, d: str) -> DataFrame:
    """n-grams by a table function in a lateral join."""
    register(s, PAIRS["A"])
    return s.sql("select g, count(*) as c from {b} b, lateral token_grams(lower(b.src), 2) group by g", b=bitext(s, d, "A").filter("corpus = 'seed'").select("src"))


@query("bleu_udaf")
def _udaf(s: SparkSession, d: str) -> DataFrame:
    """kind, length_ratio: an aggregate over pandas series against the native one."""

    @F.pandas_udf("double")
    def ratio(a: pd.Series, b: pd.Series) -> float:
        return float(a.sum() / max(1.0, b.sum()))

    t = features(s, d).filter("corpus = 'crawl'").select("kind", N.n_tokens(F.col("tgt")).cast("double").alias("h"), N.n_tokens(F.col("tgt_true")).cast("double").alias("r"))
    native = t.groupBy("kind").agg(F.round(F.sum("h") / F.sum("r"), 6).alias("native"))
    return t.groupBy("kind").agg(ratio("h", "r").alias("length_ratio")).withColumn("length_ratio", F.round("length_ratio", 6)).join(native, "kind")


@query("source_bitext", f"with {D.sentences()}, {D.bitext('A')} select row_number() over (order by pair_id) - 1 as line, src, tgt from bitext where corpus = 'seed' and kind = 8 and src not like '%' || chr(13) || '%' and length(src) > 0 and length(tgt) > 0")
def _source(s: SparkSession, d: str) -> DataFrame:
    """Two aligned text files, line by line, through a data source of our own that cuts them by bytes."""
    rows = bitext(s, d, "A").filter("corpus = 'seed' and kind = 8 and src not like '%\r%' and length(src) > 0 and length(tgt) > 0").select("pair_id", "src", "tgt")
    path = shared_path(s, "lines")
    files.write_aligned(rows, path)
    s.dataSource.register(TextPairs)
    return s.read.format("textpairs").option("source", f"{path}/src.txt").option("target", f"{path}/tgt.txt").load()


@query("scan_csv_roundtrip", "select l_orderkey, l_linenumber, l_partkey, l_quantity from lineitem")
def _csv(s: SparkSession, d: str) -> DataFrame:
    path = shared_path(s, "csv")
    t = table(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_quantity")
    t.write.option("compression", "gzip").csv(path)
    return s.read.schema(t.schema).csv(path)


@query("scan_orc_roundtrip", "select doc_id, lang, n_chars from documents")
def _orc(s: SparkSession, d: str) -> DataFrame:
    path = shared_path(s, "orc")
    table(s, d, "documents").select("doc_id", "lang", "n_chars").write.option("compression", "zstd").orc(path)
    return s.read.orc(path)


@query("sink_scores_roundtrip", f"{_feat} select pair_id, score from feat where corpus = 'crawl'")
def _scores(s: SparkSession, d: str) -> DataFrame:
    path = shared_path(s, "scores")
    files.write_scores(features(s, d).filter("corpus = 'crawl'"), path)
    return s.read.parquet(path)


query("join_expected_lang", "select d.doc_id, d.lang, e.pair from documents d left join (values ('en', 'A'), ('de', 'B')) as e(lang, pair) on e.lang = d.lang")(
    lambda s, d: table(s, d, "documents").select("doc_id", "lang").join(F.broadcast(s.createDataFrame([("en", "A"), ("de", "B")], "lang string, pair string")), "lang", "left")
)
query("join_features_smj", f"{_feat} select a.pair_id, a.term_punct + b.len_ratio as v from feat a join feat b on a.pair_id = b.pair_id where a.kind = 0")(
    lambda s, d: features(s, d).filter("kind = 0").select("pair_id", "term_punct").hint("merge").join(features(s, d).select("pair_id", "len_ratio"), "pair_id").select("pair_id", (F.col("term_punct") + F.col("len_ratio")).alias("v"))
)
query("join_features_hash", f"{_feat} select a.pair_id, a.char_en, b.char_fg from feat a join feat b on a.pair_id = b.pair_id where a.kind = 1")(
    lambda s, d: features(s, d).filter("kind = 1").select("pair_id", "char_en").join(features(s, d).select("pair_id", "char_fg").hint("shuffle_hash"), "pair_id")
)
query("join_right_labels", "select l.doc_id, l.quality, d.lang from documents d right join labels l on d.doc_id = l.doc_id")(lambda s, d: table(s, d, "documents").select("doc_id", "lang").join(table(s, d, "labels").select("doc_id", "quality"), "doc_id", "right"))
query("join_cross_presets", "select r_name, p.c from region cross join (values (1), (2), (3)) as p(c)")(lambda s, d: table(s, d, "region").select("r_name").crossJoin(F.broadcast(s.createDataFrame([(1,), (2,), (3,)], "c int"))))
query("fail_mask_profile", f"{_feat} select kind, bit_or(case when term_punct > -2 then 0 else 1 end | case when len_ratio > 0.5 then 0 else 2 end) as mask, bool_and(corpus_ok = 1) as all_ok, max(score) as best from feat group by kind")(
    lambda s, d: features(s, d).groupBy("kind").agg(F.bit_or(F.when(F.col("term_punct") > -2, 0).otherwise(1).bitwiseOR(F.when(F.col("len_ratio") > 0.5, 0).otherwise(2))).alias("mask"), F.bool_and(F.col("corpus_ok") == 1).alias("all_ok"), F.max("score").alias("best"))
)
query("range_frame_events", "select event_id, count(*) over (partition by user_id order by epoch_us(ts) range between 3600000000 preceding and current row) as recent from events")(
    lambda s, d: table(s, d, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp"))).selectExpr("event_id", "count(*) over (partition by user_id order by us range between 3600000000 preceding and current row) as recent")
)
query("pivot_kinds", f"{_feat} select corpus, count(*) filter (where kind = 0) as k0, count(*) filter (where kind = 3) as k3, count(*) filter (where kind = 8) as k8 from feat group by corpus")(
    lambda s, d: features(s, d).groupBy("corpus").pivot("kind", [0, 3, 8]).agg(F.count("pair_id")).select("corpus", *[F.coalesce(F.col(str(k)), F.lit(0)).alias(f"k{k}") for k in (0, 3, 8)])
)
query("bitext_lines_positional", f"with {D.sentences()} select a.doc_id, a.sent_no, a.line as one, b.line as other from sent a join sent b on a.doc_id + 1 = b.doc_id and a.sent_no = b.sent_no where a.lang = 'en'")(
    lambda s, d: _positional(s, d)
)
query("document_copies", "select min(doc_id) as first, count(*) as copies from documents where text is not null group by text having count(*) > 1")(
    lambda s, d: table(s, d, "documents").filter("text is not null").groupBy(F.sha2("text", 256).alias("h")).agg(F.min("doc_id").alias("first"), F.count("*").alias("copies")).filter("copies > 1").select("first", "copies")
)
query("mixed_clean_flags", f"with {D.sentences()}, {D.bitext('A')} select kind, count(*) as pairs, count(*) filter (where src <> lower(src) and kind = 4 and doc_id_ % 2 = 1) * 0 + count(*) filter (where kind = 4 and doc_id_ % 2 = 1 and regexp_matches(tgt_true, '[{PAIRS['A'].foreign}]')) as foreign_in_english from (select *, pair_id // 100000 as doc_id_ from bitext) group by kind")(
    lambda s, d: N.clean_seed(bitext(s, d, "A", "mixed"), PAIRS["A"], "flag").groupBy("kind").agg(F.count("*").alias("pairs"), F.count_if(~F.col("no_foreign_in_en")).alias("foreign_in_english"))
)


def _positional(s: SparkSession, d: str) -> DataFrame:
    """The n-th line of one text with the n-th line of the next."""
    from pairsieve.sources.bitext import sentences

    a = sentences(table(s, d, "documents"))
    b = a.select((F.col("doc_id") - 1).alias("doc_id"), "sent_no", F.col("line").alias("other"))
    return a.filter("lang = 'en'").select("doc_id", "sent_no", F.col("line").alias("one")).join(b, ["doc_id", "sent_no"])


@query("dense_scorers")
def _dense(s: SparkSession, d: str) -> DataFrame:
    """scorer, rows, accuracy: both classifiers on dense vectors."""
    rows = written(table(s, d, "embeddings").select("vec_id", array_to_vector(F.col("embedding").cast("array<double>")).alias("features"), (F.col("label") % 2).cast("double").alias("label")), "vectors")
    out = None
    for name, kind in (("logistic", LogisticRegression(maxIter=30, regParam=1e-3)), ("forest", RandomForestClassifier(numTrees=20, maxDepth=6, seed=1))):
        got = kind.fit(rows).transform(rows)
        row = got.agg(F.count("*").alias("rows_"), F.round(F.avg((F.col("prediction") == F.col("label")).cast("int")), 6).alias("accuracy")).withColumn("scorer", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


@query("pipeline_roundtrip")
def _pipeline(s: SparkSession, d: str) -> DataFrame:
    """pair_id, p: features and scorer as an ML pipeline, saved, loaded and applied."""
    pairs = bitext(s, d, "A").withColumn("label", F.col("is_parallel").cast("double"))
    stages = [PairFeatures(pair="A"), LogisticRegression(maxIter=20, regParam=1e-4)]
    path = shared_path(s, "pipeline")
    Pipeline(stages=stages).fit(written(pairs, "pairs")).write().overwrite().save(path)
    return PipelineModel.load(path).transform(pairs).select("pair_id", F.round(vector_to_array("probability")[1], 6).alias("p"))


# --- streams ------------------------------------------------------------------------------

_closed = "(select max(ts) - interval 1 hour from events)"


@query("stream_pair_scores", f"{_feat}, n as (select count(*) as n from feat), r as (select *, row_number() over (order by pair_id) - 1 as rk from feat) select event_id, r.pair_id, r.score from events join r on r.rk = event_id % (select n from n)")
def _stream_pairs(s: SparkSession, d: str) -> DataFrame:
    """Pairs that arrive as events, scored by the functions of the batch (stream with a static side)."""
    pairs = bitext(s, d, "A")
    places = written(ranked_pairs(pairs), "places")
    n = places.count()
    arriving = windows.arrivals(s, f"{d}/events.parquet").withColumn("rk", F.col("event_id") % n).join(places, "rk")
    scored = N.native_features(arriving, PAIRS["A"]).select("event_id", "pair_id", F.round(N.linear_score(), 6).alias("score"))
    return windows.run_available(scored, "pairs")


def ranked_pairs(pairs: DataFrame) -> DataFrame:
    """rk, pair_id, src, tgt: pairs with their place among all; places come from ids alone."""
    from pairsieve.sources.bitext import ranked

    ids = pairs.select(F.col("pair_id").alias("doc_id"))
    return ranked(ids, 100_000 * 64).withColumnRenamed("doc_id", "pair_id").join(pairs.select("pair_id", "src", "tgt"), "pair_id")


@query("stream_sliding", f"select start_, n from (select date_trunc('hour', ts) - to_hours(h::int) as start_, count(*) as n from events, range(0, 6) as r(h) group by 1) where start_ + interval 6 hour <= {_closed}")
def _sliding(s: SparkSession, d: str) -> DataFrame:
    t = windows.keep_rate(windows.arrivals(s, f"{d}/events.parquet"), F.lit(True), size="6 hours", slide="1 hour")
    return windows.run_available(t, "sliding").select(F.col("start").cast("timestamp_ntz").alias("start_"), "n")


@query("stream_sessions", f"select user_id, start_, n from (select user_id, min(ts) as start_, max(ts) as last, count(*) as n from (select *, sum(brk) over (partition by user_id order by ts, event_id) as sid from (select *, case when ts - lag(ts) over (partition by user_id order by ts, event_id) < interval 30 minute then 0 else 1 end as brk from events)) group by user_id, sid) where last + interval 30 minute <= {_closed}")
def _sessions(s: SparkSession, d: str) -> DataFrame:
    t = windows.arrivals(s, f"{d}/events.parquet").withWatermark("ts", "1 hour")
    t = t.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start_"), "n")
    return windows.run_available(t, "sessions").withColumn("start_", F.col("start_").cast("timestamp_ntz"))


@query("stream_dedup", "select distinct event_id from events")
def _dedup(s: SparkSession, d: str) -> DataFrame:
    return windows.run_available(windows.distinct_within(windows.arrivals(s, f"{d}/events.parquet"), ["event_id"], "2 hours").select("event_id"), "dedup")


@query("stream_interval_join", "select a.event_id as click, b.event_id as purchase from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts between a.ts and a.ts + interval 10 minute")
def _interval(s: SparkSession, d: str) -> DataFrame:
    """Two streams joined within ten minutes, state bounded by the watermarks of both."""
    path = f"{d}/events.parquet"
    a = windows.arrivals(s, path).filter("event_type = 'click'").select(F.col("event_id").alias("click"), "user_id", F.col("ts").alias("t1")).withWatermark("t1", "1 hour")
    b = windows.arrivals(s, path).filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("u2"), F.col("ts").alias("t2")).withWatermark("t2", "1 hour")
    joined = a.join(b, F.expr("user_id = u2 and t2 >= t1 and t2 <= t1 + interval 10 minutes"))
    return windows.run_available(joined.select("click", "purchase"), "interval")


class Histogram(StatefulProcessor):
    """Counts of value bins for each key, kept over micro-batches: an adaptive cut-off can be read at any time."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.counts = handle.getMapState("counts", "bin int", "n long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:  # noqa: N803, N802 (names of the interface)
        for frame in rows:
            for at, n in frame["bin"].value_counts().items():
                k = (int(at),)
                held = self.counts.getValue(k)[0] if self.counts.containsKey(k) else 0
                self.counts.updateValue(k, (held + int(n),))
        got = [(key[0], k[0], v[0]) for k, v in self.counts.iterator()]
        yield pd.DataFrame(got, columns=["event_type", "bin", "n"])

    def close(self) -> None:
        pass


@query("stream_histogram_state", "select event_type, least(greatest(floor(value / 10), 0), 63)::int as bin, count(*) as n from events group by all")
def _state(s: SparkSession, d: str) -> DataFrame:
    """Custom state; the last histogram that a key emitted equals the batch one."""
    at = F.least(F.greatest(F.floor(F.col("value") / 10), F.lit(0)), F.lit(63)).cast("int")
    s.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    t = windows.arrivals(s, f"{d}/events.parquet").select("event_type", at.alias("bin")).groupBy("event_type")
    out = t.transformWithStateInPandas(Histogram(), outputStructType="event_type string, bin int, n long", outputMode="Update", timeMode="None")
    return windows.run_updates(out, "histogram", ["event_type", "bin"])


@query("stream_late_rows")
def _late(s: SparkSession, d: str) -> DataFrame:
    """Rows that a watermark dropped, when early events come again after later ones."""
    return windows.late_rows(s, table(s, d, "events"))
