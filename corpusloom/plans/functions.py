"""Functions of one's own, each against what SQL says."""

from __future__ import annotations

from pyspark.sql import functions as F

from corpusloom.functions import tables
from corpusloom.functions.hashing import md5_int, md5_int_sql
from corpusloom.plans.registering import Plans
from corpusloom.sources.tables import load

P = Plans()
SIGNATURE = 4


@P.query("ud_word_grams", "WITH w AS (SELECT item_id, list_filter(string_split_regex(text, '\\s+'), lambda x: x <> '') AS w FROM benchmark) SELECT item_id, unnest(range(len(w) - 2))::INTEGER AS place, unnest(list_transform(range(len(w) - 2), lambda i: array_to_string(w[i + 1 : i + 3], ' '))) AS gram FROM w WHERE len(w) > 2")
def ud_word_grams(spark, sf_dir):
    """The table function, by a lateral join."""
    tables.register_tables(spark)
    return spark.sql("SELECT b.item_id, g.place, g.gram FROM {b} b, LATERAL word_grams(b.text, 3) g", b=load(spark, sf_dir, "benchmark"))


@P.query("ud_median_deviation", "SELECT user_id, round(mad(value), 6) AS mad FROM events GROUP BY user_id")
def ud_median_deviation(spark, sf_dir):
    return load(spark, sf_dir, "events", ["user_id", "value"]).groupBy("user_id").agg(F.round(tables.median_deviation(F.col("value")), 6).alias("mad"))


@P.query("ud_signature_merge", "SELECT lang, " + ", ".join(f"min({md5_int_sql(f"text || ':{i}'")}) AS s{i}" for i in range(SIGNATURE)) + " FROM documents GROUP BY lang")
def ud_signature_merge(spark, sf_dir):
    """Signatures of single texts merged into one a language, as those of the set of its texts."""
    each = load(spark, sf_dir, "documents", ["lang", "text"]).select("lang", F.array(*[md5_int(F.concat("text", F.lit(f":{i}"))) for i in range(SIGNATURE)]).alias("sig"))
    merged = each.groupBy("lang").agg(tables.least_of_each(F.col("sig"), SIGNATURE).alias("sig"))
    return merged.select("lang", *[F.col("sig")[i].alias(f"s{i}") for i in range(SIGNATURE)])


@P.query("ud_cogroup_gap", "WITH c AS (SELECT c_nationkey AS nation, avg(c_acctbal) AS a FROM customer GROUP BY 1), s AS (SELECT s_nationkey AS nation, avg(s_acctbal) AS b FROM supplier GROUP BY 1) SELECT nation, round(a - b, 6) AS gap FROM c FULL JOIN s USING (nation)")
def ud_cogroup_gap(spark, sf_dir):
    """Means first, so that a group holds a row of each table however large these are."""
    mean = lambda t, p: load(spark, sf_dir, t).groupBy(F.col(f"{p}_nationkey").alias("nation")).agg(F.avg(f"{p}_acctbal").alias("v"))
    return tables.gap_to_partner(mean("customer", "c"), mean("supplier", "s"), "nation", "v").select("nation", F.round("gap", 6).alias("gap"))


QUERIES, ORACLES = P.queries, P.oracles
