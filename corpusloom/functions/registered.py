"""SQL names for the methods' scalar functions, as SQL expressions that Catalyst inlines."""

from __future__ import annotations

from pyspark.sql import SparkSession

FUNCTIONS = {
    "u01": ("key STRING, seed STRING", "DOUBLE", "(CAST(conv(substr(md5(concat(key, ':', seed)), 1, 13), 16, 10) AS BIGINT) + 0.5D) / 4503599627370496D"),
    "pareto_keep_prob": ("score DOUBLE, alpha DOUBLE", "DOUBLE", "pow(2 - score, -alpha)"),
    "gram_word": ("word STRING", "STRING", r"regexp_replace(lower(word), '[^\\p{L}\\p{N}]', '')"),
    "lsh_accept": ("jaccard DOUBLE, bands INT, band_rows INT", "DOUBLE", "1 - pow(1 - pow(jaccard, band_rows), bands)"),
}


def register_all(spark: SparkSession) -> None:
    for name, (args, kind, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
