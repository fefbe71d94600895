"""Accuracy measures, choice scoring, and small study reports on keyed stand-in scores."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from corpusloom.functions.hashing import u01, u01_sql
from corpusloom.plans.registering import Plans
from corpusloom.sources.tables import corpus_docs, corpus_sql, load

P = Plans()
OPTIONS = f"o AS (SELECT item_id, k AS option_, -5 * {u01_sql('c', 'item_id', 'k')} AS cond, -5 * {u01_sql('u', 'item_id', 'k')} AS uncond FROM benchmark, (SELECT unnest(range(4)) AS k))"


def _options(spark, sf_dir):
    """Four answers an item with keyed log probabilities, given the question and without it."""
    rows = load(spark, sf_dir, "benchmark", ["item_id"]).withColumn("option_", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(3).cast("long"))))
    lp = lambda s: -5 * u01(s, F.col("item_id"), F.col("option_"))
    return rows.withColumns({"cond": lp("c"), "uncond": lp("u")})


@P.query("ev_choice", f"WITH {OPTIONS} SELECT item_id, arg_max(option_, cond) AS pick FROM o GROUP BY item_id")
def ev_choice(spark, sf_dir):
    return _options(spark, sf_dir).groupBy("item_id").agg(F.max_by("option_", "cond").alias("pick"))


@P.query("ev_norm_choice", f"WITH {OPTIONS} SELECT item_id, arg_max(option_, cond - uncond) AS pick FROM o GROUP BY item_id")
def ev_norm_choice(spark, sf_dir):
    return _options(spark, sf_dir).groupBy("item_id").agg(F.max_by("option_", F.col("cond") - F.col("uncond")).alias("pick"))


@P.query("ev_partial", f"WITH {OPTIONS} SELECT item_id, (cond > uncond) AS right_ FROM o WHERE option_ = 0")
def ev_partial(spark, sf_dir):
    """The same completion under the right and the wrong context."""
    return _options(spark, sf_dir).filter("option_ = 0").select("item_id", (F.col("cond") > F.col("uncond")).alias("right_"))


@P.query("am_accuracy", f"WITH {OPTIONS}, p AS (SELECT item_id, arg_max(option_, cond) AS pick FROM o GROUP BY item_id) SELECT item_id % 4 AS task, count(*) AS n, round(avg((pick = item_id % 4)::INTEGER), 6) AS accuracy FROM p GROUP BY 1")
def am_accuracy(spark, sf_dir):
    picked = ev_choice(spark, sf_dir).withColumn("task", F.col("item_id") % 4)
    return picked.groupBy("task").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg((F.col("pick") == F.col("task")).cast("int")), 6).alias("accuracy"))


@P.query("ev_all_or_nothing", "SELECT conv_id, min((length(text) % 7 <> 0)::INTEGER) AS credit FROM conversations WHERE role = 'assistant' GROUP BY conv_id")
def ev_all_or_nothing(spark, sf_dir):
    """A question counts only if all its answers are right (stand-in: by length)."""
    return load(spark, sf_dir, "conversations").filter("role = 'assistant'").groupBy("conv_id").agg(F.min((F.length("text") % 7 != 0).cast("int")).alias("credit"))


@P.query("am_macro_f1", f"WITH {OPTIONS}, p AS (SELECT item_id % 4 AS gold, arg_max(option_, cond) AS pick FROM o GROUP BY item_id), c AS (SELECT k, (SELECT count(*) FROM p WHERE gold = k AND pick = k) AS tp, (SELECT count(*) FROM p WHERE gold = k) AS g, (SELECT count(*) FROM p WHERE pick = k) AS r FROM (SELECT unnest(range(4)) AS k)) SELECT round(avg(2 * tp / (g + r)), 6) AS f1 FROM c")
def am_macro_f1(spark, sf_dir):
    p = ev_choice(spark, sf_dir).withColumn("gold", F.col("item_id") % 4)
    sides = p.select(F.col("gold").alias("k"), (F.col("gold") == F.col("pick")).cast("int").alias("tp"), F.lit(1).alias("n")).unionAll(p.select(F.col("pick").alias("k"), F.lit(0), F.lit(1)))
    return sides.groupBy("k").agg((2 * F.sum("tp") / F.sum("n")).alias("f1")).agg(F.round(F.avg("f1"), 6).alias("f1"))


@P.query("am_auc", f"WITH s AS (SELECT quality, {u01_sql(7, 'doc_id')} + 0.3 * quality AS score FROM labels), r AS (SELECT quality, rank() OVER (ORDER BY score) AS rk FROM s) SELECT round((sum(rk) FILTER (quality = 1) - count(*) FILTER (quality = 1) * (count(*) FILTER (quality = 1) + 1) / 2) / (count(*) FILTER (quality = 1) * count(*) FILTER (quality = 0)), 6) AS auc FROM r")
def am_auc(spark, sf_dir):
    """Area under the curve by rank sum; ranks come from score bins' running totals, so no window spans all rows."""
    s = load(spark, sf_dir, "labels", ["doc_id", "quality"]).withColumn("score", u01(7, F.col("doc_id")) + 0.3 * F.col("quality")).withColumn("bin", F.floor(F.col("score") * 200))
    bins = s.groupBy("bin").count().withColumn("base", F.coalesce(F.sum("count").over(Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    ranked = s.join(F.broadcast(bins.select("bin", "base")), "bin").withColumn("rk", F.col("base") + F.rank().over(Window.partitionBy("bin").orderBy("score")))
    good, n1, n0 = F.col("quality") == 1, F.count_if(F.col("quality") == 1), F.count_if(F.col("quality") == 0)
    return ranked.agg(F.round((F.sum(F.when(good, F.col("rk"))) - n1 * (n1 + 1) / 2) / (n1 * n0), 6).alias("auc"))


@P.query("mx_funnel", f"SELECT corpus, sum(strlen(text))::BIGINT AS bytes, round(sum(strlen(text)) / sum(length(text)), 6) AS bytes_a_char FROM (SELECT text, {corpus_sql()} AS corpus FROM documents) GROUP BY corpus")
def mx_funnel(spark, sf_dir):
    return corpus_docs(spark, sf_dir, "text").groupBy("corpus").agg(F.sum(F.octet_length("text")).alias("bytes"), F.round(F.sum(F.octet_length("text")) / F.sum(F.length("text")), 6).alias("bytes_a_char"))


@P.query("hs_power_law", "WITH g AS (SELECT user_id % 8 + 1 AS size_, avg(value) AS y FROM events GROUP BY 1) SELECT round(exp(regr_intercept(ln(y), ln(size_))), 5) AS a, round(-regr_slope(ln(y), ln(size_)), 5) AS b FROM g")
def hs_power_law(spark, sf_dir):
    """a x^-b by least squares on both logarithms."""
    g = load(spark, sf_dir, "events", ["user_id", "value"]).groupBy((F.col("user_id") % 8 + 1).alias("size_")).agg(F.avg("value").alias("y"))
    x, y = F.ln("size_"), F.ln("y")
    return g.agg(F.round(F.exp(F.regr_intercept(y, x)), 5).alias("a"), F.round(-F.regr_slope(y, x), 5).alias("b"))


@P.query("hs_quiz", f"SELECT user_id, CASE WHEN {u01_sql('q', 'user_id')} < 0.5 THEN 'A' ELSE 'B' END AS quiz FROM (SELECT DISTINCT user_id FROM events)")
def hs_quiz(spark, sf_dir):
    return load(spark, sf_dir, "events", ["user_id"]).distinct().select("user_id", F.when(u01("q", F.col("user_id")) < 0.5, "A").otherwise("B").alias("quiz"))


@P.query("ev_matrix", "SELECT event_type, round(avg(value) FILTER (user_id % 3 = 0), 6) AS zero_, round(avg(value) FILTER (user_id % 3 = 1), 6) AS one_, round(avg(value) FILTER (user_id % 3 = 2), 6) AS few_ FROM events GROUP BY event_type")
def ev_matrix(spark, sf_dir):
    rows = load(spark, sf_dir, "events", ["event_type", "user_id", "value"]).withColumn("setting", F.element_at(F.array(*[F.lit(x) for x in ("zero_", "one_", "few_")]), (F.col("user_id") % 3 + 1).cast("int")))
    return rows.groupBy("event_type").pivot("setting", ["zero_", "one_", "few_"]).agg(F.round(F.avg("value"), 6))


SETTINGS = ("zero", "one", "few")
SIZES = 8


@P.query("ev_matrix_sizes", "SELECT o_orderpriority AS task, o_custkey % 8 + 1 AS size_, " + ", ".join(f"round(avg(o_totalprice) FILTER (o_orderkey % 3 = {i}), 4) AS {s}_" for i, s in enumerate(SETTINGS)) + " FROM orders GROUP BY ALL")
def ev_matrix_sizes(spark, sf_dir):
    """Scores of each task at three settings for eight model sizes; prices stand in for scores."""
    rows = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderpriority", "o_totalprice"])
    names = F.array(*[F.lit(f"{s}_") for s in SETTINGS])
    rows = rows.select(F.col("o_orderpriority").alias("task"), (F.col("o_custkey") % SIZES + 1).alias("size_"), F.element_at(names, (F.col("o_orderkey") % len(SETTINGS) + 1).cast("int")).alias("setting"), "o_totalprice")
    return rows.groupBy("task", "size_").pivot("setting", [f"{s}_" for s in SETTINGS]).agg(F.round(F.avg("o_totalprice"), 4))


QUERIES, ORACLES = P.queries, P.oracles
