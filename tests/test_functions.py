"""SQL functions agree with their column twins."""

from pyspark.sql import functions as F

from corpusloom.functions.hashing import u01
from corpusloom.functions.registered import register_all


def test_registered_functions(spark):
    register_all(spark)
    row = spark.range(7, 8).select(F.expr("u01(CAST(id AS STRING), '42')").alias("sql"), u01(42, F.col("id")).alias("column"), F.expr("gram_word('Foo-Bar!')").alias("w"), F.expr("pareto_keep_prob(1D, 9D)").alias("p"), F.expr("lsh_accept(0.1D, 10, 1)").alias("a")).first()
    assert row["sql"] == row["column"] and row["w"] == "foobar" and row["p"] == 1
    assert abs(row["a"] - 0.6513) < 1e-3


def test_manifest_shards_are_partitions(spark, tmp_path):
    import json

    import pyarrow as pa
    import pyarrow.parquet as pq

    from corpusloom.sources import shard_manifest

    pq.write_table(pa.table({"doc_id": [1, 2], "text": ["a", None]}), f"{tmp_path}/x.parquet")
    (tmp_path / "y.jsonl").write_text(json.dumps({"doc_id": 3, "text": "c"}) + "\n")
    (tmp_path / "list").write_text("# shards\nx.parquet\n\ny.jsonl\n")
    (tmp_path / "none").write_text("")
    shard_manifest.register(spark)
    read = spark.read.format("shard_manifest").load(f"{tmp_path}/list")
    assert read.rdd.getNumPartitions() == 2
    assert sorted(map(tuple, read.collect())) == [("x.parquet", 0, 1, "a"), ("x.parquet", 1, 2, None), ("y.jsonl", 0, 3, "c")]
    assert spark.read.format("shard_manifest").load(f"{tmp_path}/none").count() == 0


def test_table_function_of_odd_texts(spark):
    from corpusloom.functions.tables import register_tables

    register_tables(spark)
    got = lambda text, n: [tuple(r) for r in spark.sql(f"SELECT * FROM word_grams({text}, {n})").collect()]
    assert got("'a b c'", 2) == [(0, "a b"), (1, "b c")]
    assert got("NULL", 2) == got("''", 1) == got("'a'", 0) == got("'a'", 2) == []
