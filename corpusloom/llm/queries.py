"""Registered queries of the training-data operators, and their SQL where SQL can express them.

Every query applies its operator to the whole table with the parameters used
in production, and derives the columns it returns from the operator's output.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from corpusloom.llm import fingerprints, html_layout, language_id, license_scan, mixing, packing, progressive_jpeg, quality_nbsvm, signature_join, url_filters

Query = Callable[[SparkSession, str], DataFrame]

URL_RULES = [
    url_filters.Rule("allow", "com/"),
    url_filters.Rule("block", "example.com/en/"),
    url_filters.Rule("allow", "www.example.com/en/"),
    url_filters.Rule("block", "net/es/"),
    url_filters.Rule("block", "net/fr/"),
]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    return mixing.mix(docs).select("doc_id", "source", "n_copies", "copy", "order_key", F.length(F.coalesce("text", F.lit(""))).cast("long").alias("text_chars"), F.md5(F.coalesce("text", F.lit(""))).alias("text_md5"))


def op2_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return progressive_jpeg.media_features(table(spark, sf_dir, "documents"))


def op3_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    return url_filters.judge_urls(pages, URL_RULES).select("page_id", "host", "path", "rule", "verdict")


def op4_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.edited_and_next(table(spark, sf_dir, "documents"))


def op5_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"))


def op6_signature_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return signature_join.link_components(table(spark, sf_dir, "documents"))


def fold(doc_id: Column, folds: int) -> Column:
    """Remainder of the crc32 of the id's text; -1 for a null id, which is in no fold."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % folds, F.lit(-1))


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    held_out = fold(F.col("doc_id"), 4) == 2
    model = language_id.train(docs, ~held_out)
    scored = language_id.score(docs.select("doc_id", "text"), model, keep=["doc_id"])
    return scored.select("doc_id", held_out.alias("held_out"), "lang_pred", "score", "cross_entropy", "n_letters", "rejected")


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    held_out = fold(F.col("doc_id"), 3) == 1
    model = quality_nbsvm.train(docs, table(spark, sf_dir, "labels"), ~held_out)
    return quality_nbsvm.score(docs, model, keep=["doc_id"]).select("doc_id", held_out.alias("held_out"), "score", "predicted")


def op9_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.summarise(license_scan.scan(table(spark, sf_dir, "documents")))


def op10_html_layout(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = html_layout.extract(table(spark, sf_dir, "pages"), keep=["page_id"])
    return pages.withColumn("n_chars", F.length("text").cast("long"))


QUERIES: dict[str, Query] = {f.__name__: f for f in (op1_mixing, op2_media, op3_url_filters, op4_fingerprints, op5_packing, op6_signature_join, op7_language_id, op8_quality, op9_license_scan, op10_html_layout)}

ORACLES: dict[str, str] = {
    "op1_mixing": """
        WITH sizes AS (
            SELECT source, sum(greatest(length(coalesce(text, '')), 1)) AS size FROM documents GROUP BY source),
        rates AS (
            SELECT source, sum(size) OVER () / count(*) OVER () / size AS rate FROM sizes),
        parts AS (
            SELECT source, rate, greatest(1, ceil(rate / 64)) AS draws, rate / greatest(1, ceil(rate / 64)) AS mean FROM rates),
        steps AS (
            SELECT source, k, exp(k * ln(mean) - mean - lgamma(k + 1)) AS p
            FROM parts, LATERAL (SELECT unnest(generate_series(0, CAST(ceil(mean + 10 * sqrt(mean) + 30) AS BIGINT))) AS k)),
        cumulative AS (
            SELECT source, sum(p) OVER (PARTITION BY source ORDER BY k) AS c FROM steps),
        draws AS (
            SELECT d.doc_id, d.source, d.text, i,
                   (('0x' || substr(md5(d.doc_id || ':' || i || ':42'), 1, 13))::BIGINT + 0.5::DOUBLE) / 4503599627370496.0::DOUBLE AS u
            FROM documents d JOIN parts p ON d.source IS NOT DISTINCT FROM p.source,
                 LATERAL (SELECT unnest(generate_series(1, CAST(p.draws AS BIGINT))) AS i)),
        counted AS (
            SELECT doc_id, any_value(d.source) AS source, any_value(text) AS text, count(c.c) AS n
            FROM draws d LEFT JOIN cumulative c ON d.source IS NOT DISTINCT FROM c.source AND c.c < d.u
            GROUP BY doc_id)
        SELECT doc_id, source, n::INTEGER AS n_copies, copy::INTEGER AS copy,
               (('0x' || substr(md5(doc_id || ':' || copy || ':43'), 1, 13))::BIGINT + 0.5::DOUBLE) / 4503599627370496.0::DOUBLE AS order_key,
               length(coalesce(text, '')) AS text_chars, md5(coalesce(text, '')) AS text_md5
        FROM counted, LATERAL (SELECT unnest(generate_series(1, n)) AS copy) WHERE n > 0
    """,
    "op3_url_filters": r"""
        WITH parts AS (
            SELECT page_id,
                   translate(regexp_extract(coalesce(url, ''), '^.*?://([^/?#]*)', 1, 's'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
                   regexp_extract(coalesce(url, ''), '^.*?://[^/?#]*([^?#]*)', 1, 's') AS path
            FROM pages),
        judged AS (
            SELECT *, CASE
                WHEN (host = 'www.example.com' OR host LIKE '%.www.example.com') AND path LIKE '/en/%' THEN 'www.example.com/en/'
                WHEN (host = 'example.com' OR host LIKE '%.example.com') AND path LIKE '/en/%' THEN 'example.com/en/'
                WHEN (host = 'net' OR host LIKE '%.net') AND path LIKE '/es/%' THEN 'net/es/'
                WHEN (host = 'net' OR host LIKE '%.net') AND path LIKE '/fr/%' THEN 'net/fr/'
                WHEN (host = 'com' OR host LIKE '%.com') AND path LIKE '/%' THEN 'com/' END AS rule
            FROM parts)
        SELECT page_id, host, path, rule,
               CASE WHEN rule IN ('example.com/en/', 'net/es/', 'net/fr/') THEN 'block' ELSE 'allow' END AS verdict
        FROM judged
    """,
}
