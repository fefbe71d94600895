"""Streams of crawl shards and study answers.

Each has a batch twin, so a test can hold one against the other.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from corpusloom.functions.words import grams, plain_words
from corpusloom.operators.contamination import bench_grams
from corpusloom.sources.tables import SCHEMAS


def shard_stream(spark: SparkSession, path: str, name: str = "documents", files_a_trigger: int = 1) -> DataFrame:
    """Arriving Parquet files of a given table."""
    return spark.readStream.schema(SCHEMAS[name]).option("maxFilesPerTrigger", files_a_trigger).parquet(path)


def flag_collisions(docs: DataFrame, bench: DataFrame, exempt: DataFrame | None = None, n: int = 13) -> DataFrame:
    """doc_id, gram of every collision; stateless, so it runs on a stream or a batch alike.

    exempt: grams that the batches so far found common; a stream can only use a
    list that lags behind.
    """
    asked = bench_grams(bench, n)
    if exempt is not None:
        asked = asked.join(exempt.select("gram"), "gram", "left_anti")
    split = docs.select("doc_id", plain_words(F.col("text")).alias("words"))
    return split.select("doc_id", F.explode(grams(F.col("words"), n)).alias("gram")).join(F.broadcast(asked), "gram").select("doc_id", "gram")


def first_copies(docs: DataFrame, ts: str = "ts", delay: str = "1 hour") -> DataFrame:
    """Exact copies within the delay are dropped; state is bounded by the watermark."""
    marked = docs.withColumn("text_md5", F.md5("text"))
    return marked.withWatermark(ts, delay).dropDuplicatesWithinWatermark(["text_md5"]) if docs.isStreaming else marked.dropDuplicates(["text_md5"])


def windowed_counts(events: DataFrame, kind: str = "tumbling", late: str = "1 hour") -> DataFrame:
    """Counts of answers by time window and type: tumbling, sliding or session (by user)."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp"))
    if events.isStreaming:
        timed = timed.withWatermark("ts", late)
    if kind == "session":
        return timed.groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").count()
    frame = F.window("ts", "1 day") if kind == "tumbling" else F.window("ts", "2 hours", "30 minutes")
    return timed.groupBy(frame.alias("w"), "event_type").count()


def purchases_after_views(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """view_id, purchase_id: purchases within an hour after a view of the same user.

    Both sides of a stream carry the watermark, so its state is let go once no
    purchase can still be in time; rows later than ``late`` are dropped.
    """
    timed = events.withColumn("ts", F.col("ts").cast("timestamp"))
    if events.isStreaming:
        timed = timed.withWatermark("ts", late)
    side = lambda kind: timed.filter(F.col("event_type") == kind).select(F.col("event_id").alias(f"{kind}_id"), F.col("user_id").alias(f"{kind}_user"), F.col("ts").alias(f"{kind}_ts"))
    in_time = F.expr("purchase_user = view_user AND purchase_ts > view_ts AND purchase_ts <= view_ts + INTERVAL 1 HOUR")
    return side("view").join(side("purchase"), in_time).select("view_id", "purchase_id")


def run_once(stream: DataFrame, name: str, checkpoint: str, mode: str = "append"):
    """Drain what is there into a memory table and stop; a second call with the same checkpoint continues."""
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return q
