"""Benchmark overlap: N by benchmark, dirty and clean items, score comparison, verdicts."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpusloom.functions.words import grams, plain_words
from corpusloom.operators.contamination import small

LOW, HIGH = 8, 13


def bench_items(bench: DataFrame) -> DataFrame:
    """bench, split, item_id, text, words, n_words."""
    named = bench.select(F.concat(F.lit("bench_"), (F.col("item_id") % 4).cast("string")).alias("bench"), F.when(F.floor(F.col("item_id") / 4) % 2 == 0, "dev").otherwise("test").alias("split"), "item_id", "text", plain_words(F.col("text")).alias("words"))
    return named.withColumn("n_words", F.size("words").cast("long"))


def choose_n(items: DataFrame, percent: float = 0.05, low: int = LOW, high: int = HIGH) -> DataFrame:
    """bench, n: the given percentile of lengths in words, at least low and at most high."""
    return items.groupBy("bench").agg(F.greatest(F.lit(low), F.least(F.lit(high), F.floor(F.percentile("n_words", percent)))).cast("int").alias("n"))


def label_overlap(docs: DataFrame, items: DataFrame, n_by_bench: DataFrame, short: str = "skip") -> DataFrame:
    """bench, split, item_id, n, dirty, n_hits, n_docs.

    short: items of fewer than n words are ``skip`` (clean: they have no gram),
    ``whole`` (must match in full) or ``ignore`` (left out below 8 words).
    One probe of the corpus for each distinct N; benchmarks' grams are broadcast.
    """
    own = items.join(F.broadcast(n_by_bench), "bench")
    if short == "ignore":
        own = own.filter(F.col("n_words") >= LOW)
    size = F.least("n", "n_words") if short == "whole" else F.col("n")
    own = own.withColumn("size_", size.cast("int")).filter("size_ > 0")
    words = docs.select("doc_id", plain_words(F.col("text")).alias("words"))
    found = None
    for n in sorted(r["size_"] for r in own.select("size_").distinct().collect()):
        asked = own.filter(F.col("size_") == n).select("item_id", F.explode(F.array_distinct(grams(F.col("words"), n))).alias("gram"))
        hits = words.select("doc_id", F.explode(grams(F.col("words"), n)).alias("gram")).join(small(asked), "gram")
        part = hits.groupBy("item_id").agg(F.count(F.lit(1)).alias("n_hits"), F.count_distinct("doc_id").alias("n_docs"))
        found = part if found is None else found.unionByName(part)
    base = own.select("bench", "split", "item_id", F.col("size_").alias("n"))
    if found is None:
        return base.select("*", F.lit(0).alias("dirty"), F.lit(0).cast("long").alias("n_hits"), F.lit(0).cast("long").alias("n_docs"))
    zero = F.lit(0).cast("long")
    return base.join(found, "item_id", "left").select("bench", "split", "item_id", "n", F.col("n_hits").isNotNull().cast("int").alias("dirty"), F.coalesce("n_hits", zero).alias("n_hits"), F.coalesce("n_docs", zero).alias("n_docs"))


def relative_difference(clean: Column, whole: Column, form: str = "plain") -> Column:
    """``plain``: change from all to clean over all; ``symmetric``: over their mean, which the printed tables follow."""
    return (clean - whole) / whole if form == "plain" else 2 * (clean - whole) / (clean + whole)


def overlap_table(scores: DataFrame, labels: DataFrame, by: tuple[str, ...] = ("bench", "split", "model")) -> DataFrame:
    """Counts, mean scores and relative differences; a mean over no item is null."""
    rows = scores.join(labels, "item_id")
    mean = lambda c: F.round(F.avg(c), 6)
    out = rows.groupBy(*by).agg(F.count(F.lit(1)).alias("total"), F.sum("dirty").alias("dirty"), mean("score").alias("all_score"), mean(F.when(F.col("dirty") == 1, F.col("score"))).alias("dirty_score"), mean(F.when(F.col("dirty") == 0, F.col("score"))).alias("clean_score"))
    rel = lambda form: F.round(relative_difference(F.col("clean_score"), F.col("all_score"), form), 6)
    return out.withColumns({"clean": F.col("total") - F.col("dirty"), "clean_share": F.round(1 - F.col("dirty") / F.col("total"), 6), "rel_plain": rel("plain"), "rel_symmetric": rel("symmetric")})


def verdict(rel: Column, warn: float = 0.01, alarm: float = 0.02) -> Column:
    return F.when(rel.isNull(), "unknown").when(rel < -alarm, "over-fit").when(rel < -warn, "doubtful").when(rel > alarm, "easier items removed").otherwise("no effect")
