"""Streams give what their batch twins give."""

from pyspark.sql import functions as F

from corpusloom.sources.tables import load
from corpusloom.streaming import shards

SF = "/root/testdata/sf0.001"


def test_flagged_stream_equals_batch(spark, tmp_path):
    docs, bench = load(spark, SF, "documents"), load(spark, SF, "benchmark")
    docs.withColumn("shard", F.col("doc_id") % 5).repartition(5, "shard").drop("shard").write.parquet(f"{tmp_path}/in")
    shards.run_once(shards.flag_collisions(shards.shard_stream(spark, f"{tmp_path}/in"), bench), "flags", f"{tmp_path}/cp")
    batch = sorted(map(tuple, shards.flag_collisions(docs, bench).collect()))
    assert sorted(map(tuple, spark.table("flags").collect())) == batch and batch


def test_windowed_stream_equals_batch(spark, tmp_path):
    events = load(spark, SF, "events")
    events.repartition(3).write.parquet(f"{tmp_path}/in")
    stream = shards.windowed_counts(shards.shard_stream(spark, f"{tmp_path}/in", "events", 10))
    shards.run_once(stream, "counts", f"{tmp_path}/cp", "complete")
    assert sorted(spark.table("counts").select("w.start", "event_type", "count").collect()) == sorted(shards.windowed_counts(events).select("w.start", "event_type", "count").collect())


def test_stream_join_equals_batch(spark, tmp_path):
    events = load(spark, "/root/testdata/sf0.01", "events")
    events.repartition(2).write.parquet(f"{tmp_path}/in")
    stream = shards.purchases_after_views(shards.shard_stream(spark, f"{tmp_path}/in", "events", 10))
    shards.run_once(stream, "views_bought", f"{tmp_path}/cp")
    batch = sorted(map(tuple, shards.purchases_after_views(events).collect()))
    assert sorted(map(tuple, spark.table("views_bought").collect())) == batch and batch
