"""Mixing sources to target weights by Poisson replication.

A source's rate is its share of the budget over its own size.  Every document
is repeated as often as the inverse of a Poisson distribution with that mean
says at a uniform number that depends on the document's id and the seed, so the
result does not change with partitioning or retries.  The copies are then
shuffled globally: dealt out by a hash of (document, copy) and ordered by it.

Rates above ``CHUNK`` are sums of independent draws of at most ``CHUNK`` each,
which is the same distribution and keeps the tables short.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpusloom.llm.common import u01, written

CHUNK = 64.0
#: Sources whose tables may be broadcast; more are joined by a shuffle, whose hot partitions AQE splits.
BROADCAST_SOURCES = 10_000


def source_sizes(docs: DataFrame, source: str = "source") -> DataFrame:
    """Documents and characters of each source (null is a source of its own); a document counts one character at least."""
    size = F.greatest(F.length(F.coalesce("text", F.lit(""))), F.lit(1)).cast("long")
    return docs.groupBy(F.col(source).alias("source")).agg(F.count(F.lit(1)).alias("n_docs"), F.sum(size).alias("size"))


def mixing_rates(sizes: DataFrame, weights: DataFrame | None = None, budget: float | None = None) -> DataFrame:
    """source, size, rate.  No weights: equal ones.  No budget: the size of all sources.  A source without a weight has rate 0."""
    table = sizes.withColumn("weight", F.lit(1.0)) if weights is None else sizes.join(weights.select(F.col("source").alias("__s"), F.col("weight").cast("double").alias("weight")), F.col("source").eqNullSafe(F.col("__s")), "left").drop("__s").fillna(0.0, ["weight"])
    total = table.agg(F.sum("size").alias("size"), F.sum("weight").alias("weight")).first()
    budget = float(total["size"] or 0) if budget is None else budget
    scale = budget / total["weight"] if total["weight"] else 0.0
    return table.select("source", "size", (F.col("weight") * F.lit(scale) / F.col("size")).alias("rate"))


def _cumulative(mean: Column) -> Column:
    """P(X <= k) for k = 0, 1, ... until what is left is under the spacing of the uniform numbers."""
    last = F.ceil(mean + 10 * F.sqrt(mean) + 30).cast("int")
    p0 = F.exp(-mean)
    start = F.struct(F.array(p0).alias("all"), p0.alias("p"), p0.alias("c"))

    def step(s: Column, k: Column) -> Column:
        p = s["p"] * mean / k
        return F.struct(F.concat(s["all"], F.array(s["c"] + p)).alias("all"), p.alias("p"), (s["c"] + p).alias("c"))

    return F.aggregate(F.sequence(F.lit(1), last), start, step, lambda s: s["all"])


def replicate(docs: DataFrame, rates: DataFrame, seed: int = 42, source: str = "source") -> DataFrame:
    """Every document as often as its draw says, with n_copies, copy (from 1) and rate; documents drawn 0 times go.

    The draw depends on doc_id, or for a null id on the text, so repeated rows
    are repeated alike.  Columns of the input with those names are replaced.
    """
    draws = F.greatest(F.lit(1), F.ceil(F.col("rate") / CHUNK)).cast("int")
    table = rates.select(F.col("source").alias("__source"), F.col("rate"), draws.alias("__draws")).withColumn("__cdf", _cumulative(F.col("rate") / F.col("__draws")))
    if rates.count() <= BROADCAST_SOURCES:
        table = F.broadcast(table)
    kept = docs.drop("rate", "n_copies", "copy", "order_key")
    joined = kept.join(table, F.col(source).eqNullSafe(F.col("__source")))
    key = F.coalesce(F.col("doc_id").cast("string"), F.md5(F.coalesce("text", F.lit(""))))

    def draw(total: Column, i: Column) -> Column:
        u = u01(seed, key, i)
        return total + F.size(F.filter("__cdf", lambda c: c < u))

    counted = joined.withColumn("n_copies", F.aggregate(F.sequence(F.lit(1), F.col("__draws")), F.lit(0), draw))
    copies = counted.filter("n_copies > 0").withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("n_copies"))))
    return copies.withColumn("order_key", u01(seed + 1, key, F.col("copy"))).drop("__source", "__draws", "__cdf")


def global_shuffle(copies: DataFrame, partitions: int | None = None) -> DataFrame:
    """Deal the rows out at random and order each part at random, both by order_key."""
    n = partitions or int(copies.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return copies.repartition(n, "order_key").sortWithinPartitions("order_key", "doc_id")


def mix(docs: DataFrame, weights: DataFrame | None = None, budget: float | None = None, seed: int = 42, source: str = "source") -> DataFrame:
    """Rates from the table's own sizes, Poisson replication, global shuffle.  An empty table gives an empty one."""
    sizes = written(source_sizes(docs, source), "source_sizes")
    return global_shuffle(replicate(docs, mixing_rates(sizes, weights, budget), seed, source))
