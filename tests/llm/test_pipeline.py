"""The pipeline's stages on a small table with copies."""

from pyspark.sql import functions as F

import corpus_pipeline
from corpusloom.llm import queries


def test_stages_take_effect(spark, tmp_path):
    words = [f"word{i}" for i in range(400)]
    good = [(i, " ".join(words[(i * 7 + k * (i + 3)) % 400] for k in range(60)) + ".", "en", f"src{i % 3}", 1) for i in range(80)]
    copies = [(200 + i, good[i][1], "en", "src1", 1) for i in range(20)]
    bad = [(300 + i, "BUY!!! $$$ ### NOW!!! " * 9, "en", "src2", 1) for i in range(60)]
    docs = spark.createDataFrame(good + copies + bad, "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(r[0], int(r[0] < 300), 0) for r in good + copies + bad], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    kept = corpus_pipeline.quality(spark, docs, str(tmp_path))
    assert {r["doc_id"] for r in kept.collect()} == {r[0] for r in good + copies}
    alone = corpus_pipeline.near_duplicates(spark, kept, str(tmp_path))
    assert {r["doc_id"] for r in alone.collect()} == {r[0] for r in good}
    assert corpus_pipeline.mixture(spark, alone, str(tmp_path)).columns == corpus_pipeline.COLUMNS
    out = corpus_pipeline.run(spark, str(tmp_path))
    assert out.agg(F.max(F.col("offset") + F.col("length"))).first()[0] <= 1024


def prose(k, n=60):
    return " ".join(f"word{(k * 37 + j * (k % 11 + 1)) % 997}" for j in range(n))


def test_near_duplicates_by_text_whatever_the_ids(spark):
    rows = [(None, prose(1)), (None, prose(1)), (None, prose(2)), (7, prose(3)), (7, prose(4)), (7, prose(4) + " end"), (8, None), (9, ""), (9, "")]
    docs = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long").withColumn("component_id", F.lit("mine"))
    got = sorted((r["text"] or "").removesuffix(" end") for r in corpus_pipeline.near_duplicates(spark, docs, "").collect())
    assert got == sorted(["", "", prose(1), prose(2), prose(3), prose(4)])


def test_stages_with_awkward_rows(spark, tmp_path):
    rows = [(None, None, None, None, None), (1, "", "en", "a", 0), (2, prose(5), None, None, 1), (2, prose(5), None, None, 1), (3, "word " * 9000, "en", "a", 2), (4, "!! 12", "en", "b", 3)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").withColumns({c: F.lit("mine") for c in ("score", "rate", "key", "sequence_id")})
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    kept = corpus_pipeline.quality(spark, docs, str(tmp_path))
    assert kept.count() == len(rows)
    read = corpus_pipeline.language(spark, docs, str(tmp_path))
    assert sorted(r["doc_id"] for r in read.collect()) == [2, 2, 3]
    assert corpus_pipeline.near_duplicates(spark, docs, str(tmp_path)).count() == len(rows) - 1
    assert corpus_pipeline.mixture(spark, docs, str(tmp_path)).columns == corpus_pipeline.COLUMNS
    lengths = corpus_pipeline.sequences(spark, docs, str(tmp_path)).groupBy("doc_id").agg(F.sum("length").alias("n"))
    assert {r["doc_id"]: r["n"] for r in lengths.collect()}[1] == 1
    empty = docs.limit(0)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, str(tmp_path)).count() == 0, name


def test_names_and_oracles():
    assert [s[0] for s in corpus_pipeline.STAGES] == ["quality", "language", "near_duplicates", "mixture", "sequences"]
    assert sorted(int(q[2:].split("_")[0]) for q in queries.QUERIES) == list(range(1, 11))
    assert set(queries.ORACLES) <= set(queries.QUERIES)
