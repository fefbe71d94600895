"""A corpus pipeline of five stages over the table documents.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; its result is
written as Parquet and read again as the next stage's docs.  All but the last
return the columns of documents.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from corpusloom.llm import language_id, mixing, packing, quality_nbsvm, signature_join
from corpusloom.llm.common import shared_dir
from corpusloom.llm.queries import fold, table

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: Near duplicates: words of a shingle, and similarity in percent.
SHINGLE, PERCENT = 5, 80
#: Ids of dropped documents that may be broadcast.
BROADCAST_IDS = 1_000_000


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier does not reject: score 0.5 or more.  Trained on the labels' training folds.

    Null and empty texts are scored like others; without labels of both classes
    every document stays.
    """
    model = quality_nbsvm.train(docs, table(spark, sf_dir, "labels"), fold(F.col("doc_id"), 3) != 1)
    return quality_nbsvm.score(docs.select(COLUMNS), model).filter("predicted = 1").select(COLUMNS)


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in one of the learned languages; those without a letter go, and those beyond what many different texts of their likeliest language reach."""
    model = language_id.train(docs, fold(F.col("doc_id"), 4) != 2)
    return language_id.score(docs.select(COLUMNS), model).filter("NOT rejected").select(COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies one document: that with the least id.

    Where ids are null or repeated, a hash of all columns stands for the row, so
    each is judged by its own text, and the least hash of a group stays; of
    equal rows one.  Texts without a word are copies of nothing.
    """
    own = docs.select(COLUMNS)
    odd = own.filter("doc_id IS NULL").limit(1).count() or own.groupBy("doc_id").count().filter("count > 1").limit(1).count()
    if odd:
        own = own.dropDuplicates(COLUMNS).withColumn("__id", F.xxhash64(*COLUMNS))
    else:
        own = own.withColumn("__id", F.col("doc_id"))
    linked = signature_join.link_components(own.select(F.col("__id").alias("doc_id"), "text"), SHINGLE, PERCENT)
    gone = linked.filter("doc_id != component_id").select(F.col("doc_id").alias("__id")).distinct()
    few = gone.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS
    return own.join(F.broadcast(gone) if few else gone, "__id", "left_anti").select(COLUMNS)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources at equal weight in as many characters as there are, by Poisson replication.  A null source is a source; an empty text counts as one character."""
    return mixing.mix(docs.select(COLUMNS)).select(COLUMNS)


def sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents with their sequence and offset.  A null or empty text is its end mark alone."""
    return packing.pack_documents(docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality", quality),
    ("language", language),
    ("near_duplicates", near_duplicates),
    ("mixture", mixture),
    ("sequences", sequences),
]

#: The classifiers and the packing are beyond SQL; tests compare the filters with their operators' models, near copies and sequences with brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written to the shared folder and read again."""
    base = f"{shared_dir(spark)}/corpusloom/pipeline-{uuid.uuid4().hex}"
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.parquet(f"{base}/{name}")
        docs = spark.read.parquet(f"{base}/{name}")
    return docs


QUERIES = {"pipeline": run}
ORACLES = {"pipeline": ORACLE_SQL}
