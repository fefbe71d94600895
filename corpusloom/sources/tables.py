"""Declared schemas of the given tables and a pruned Parquet scan."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "embeddings": "vec_id long, embedding array<float>, label int",
    "pages": "page_id long, url string, html string",
    "benchmark": "item_id long, text string",
    "labels": "doc_id long, quality int, toxic int",
    "conversations": "conv_id long, turn long, role string, text string",
}


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """A table under its declared schema; ``columns`` prunes the scan."""
    df = spark.read.schema(SCHEMAS[name]).parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


# Which collection a numbered source stands for: upper end of the numbers, in order.
CORPORA = [(11, "crawl"), (15, "links"), (16, "books_a"), (18, "books_b"), (19, "encyclopedia")]


def corpus_of(source: Column) -> Column:
    k = F.regexp_extract(source, r"(\d+)$", 1).cast("int")
    out = F.when(k <= CORPORA[0][0], CORPORA[0][1])
    for top, name in CORPORA[1:]:
        out = out.when(k <= top, name)
    return out


def corpus_sql(source: str = "source") -> str:
    k = rf"CAST(regexp_extract({source}, '(\d+)$', 1) AS INTEGER)"
    return "CASE " + " ".join(f"WHEN {k} <= {top} THEN '{name}'" for top, name in CORPORA) + " END"


def corpus_docs(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    return load(spark, sf_dir, "documents", [*columns, "source"]).withColumn("corpus", corpus_of(F.col("source"))).drop("source")
