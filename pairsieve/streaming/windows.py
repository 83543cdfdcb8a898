"""Streams of arrivals: windows under a watermark, deduplication, runs over what is available."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from pairsieve.operators.storage import shared_path


def arrivals(spark: SparkSession, path: str, files: int = 100) -> DataFrame:
    """Stream of event files; ``ts`` becomes a timestamp with time zone, as watermarks need."""
    schema = spark.read.parquet(path).schema
    source = path if path.endswith("*") else f"{path}*"
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).option("recursiveFileLookup", "true").parquet(source).withColumn("ts", F.col("ts").cast("timestamp"))


def keep_rate(events: DataFrame, kept, late: str = "1 hour", size: str = "1 day", slide: str | None = None) -> DataFrame:
    """start, events, kept in each window; stream and batch alike."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", late).groupBy(w.alias("w")).agg(F.count("*").alias("n"), F.count_if(kept).alias("kept")).select(F.col("w.start").alias("start"), "n", "kept")


def distinct_within(events: DataFrame, keys: list[str], late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(keys)


def run_available(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Processes all that is there, exactly once by checkpoint, and reads the sink back."""
    out, state = shared_path(stream.sparkSession, name), shared_path(stream.sparkSession, f"{name}-state")
    q = stream.writeStream.format("parquet").outputMode(mode).option("path", out).option("checkpointLocation", state).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(out)


def run_updates(stream: DataFrame, name: str, key: list[str]) -> DataFrame:
    """Runs a stream of updates through foreachBatch, a folder a batch so that a repeated batch replaces itself; the last row of each key."""
    spark = stream.sparkSession
    out, state = shared_path(spark, name), shared_path(spark, f"{name}-state")

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    stream.writeStream.outputMode("update").foreachBatch(put).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.schema(StructType([*stream.schema.fields, StructField("batch", LongType())])).option("basePath", out).parquet(out)
    rest = [c for c in stream.columns if c not in key]
    return rows.groupBy(*key).agg(F.max_by(F.struct(*rest), "batch").alias("v")).select(*key, "v.*")


def late_rows(spark: SparkSession, events: DataFrame, late: str = "1 hour") -> DataFrame:
    """One row: windows, counted, dropped.  All events come first, then those of the third day again, long after the watermark."""
    path, out, state = shared_path(spark, "arrivals"), shared_path(spark, "late"), shared_path(spark, "late-state")
    events = events.select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    day = F.date_trunc("day", "ts")
    third = events.select(F.date_add(F.min(day).cast("date"), 2).alias("third"))
    again = events.crossJoin(F.broadcast(third)).filter(F.to_date("ts") == F.col("third")).drop("third")
    events.coalesce(1).write.parquet(f"{path}/run=0")
    stream = spark.readStream.schema(events.schema).option("recursiveFileLookup", "true").parquet(path)

    def run() -> int:
        t = stream.withWatermark("ts", late).groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")
        q = t.writeStream.format("parquet").outputMode("append").option("path", out).option("checkpointLocation", state).trigger(availableNow=True).start()
        q.awaitTermination()
        return sum(int(o.get("numRowsDroppedByWatermark", 0)) for p in q.recentProgress for o in p["stateOperators"])

    run()
    again.write.parquet(f"{path}/run=1")
    dropped = run()  # starts again from the checkpoint
    got = spark.read.schema("start timestamp, n long").parquet(out).agg(F.count("*").alias("windows"), F.sum("n").alias("counted"))
    return got.withColumn("dropped", F.lit(dropped).cast("long"))
