"""Mixture plans, sampling with epochs, sequence packing by prefix sums, schedules."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from corpusloom.functions.hashing import u01
from corpusloom.functions.words import tokens

CONTEXT = 2048
#: Documents of a bucket of the running sums, about.
BUCKET_ROWS = 50_000


def ffn_width(d_model: int) -> int:
    """Width of the feed-forward layer: four times the model's."""
    return 4 * d_model


def token_volume(docs: DataFrame, by: str = "corpus") -> DataFrame:
    return docs.groupBy(by).agg(F.sum(F.size(tokens(F.col("text")))).cast("long").alias("tokens"), F.count(F.lit(1)).alias("n_docs"))


def mixture_plan(volume: DataFrame, weights: DataFrame, budget: float) -> DataFrame:
    """corpus, tokens, weight, draw_tokens, epochs."""
    joined = volume.join(F.broadcast(weights), "corpus")
    return joined.select("corpus", "tokens", "weight", F.round(F.col("weight") * budget, 4).alias("draw_tokens"), F.round(F.col("weight") * budget / F.col("tokens"), 6).alias("epochs"))


def sample_mixture(docs: DataFrame, plan: DataFrame, seed: int = 42) -> DataFrame:
    """Whole passes plus a keyed draw for the fraction; one row a copy."""
    m = F.floor("epochs") + (u01(seed, F.col("doc_id")) < F.col("epochs") - F.floor("epochs")).cast("long")
    return docs.join(F.broadcast(plan.select("corpus", "epochs")), "corpus").withColumn("m", m).filter("m > 0").withColumn("copy_no", F.explode(F.sequence(F.lit(1).cast("long"), F.col("m"))))


def pack_sequences(lengths: DataFrame, ctx: int = CONTEXT, sep: int = 1, seed: int = 1, buckets: int | None = None) -> DataFrame:
    """seq_id, doc_id, doc_from, doc_to of documents (doc_id, n) laid end to end in a keyed order, a separator after each.

    The running sum has two levels: totals of hash buckets (``buckets`` rows)
    give each bucket its offset, and a window runs inside a bucket only.  Buckets
    follow the counted documents; their number does not change the result.
    """
    buckets = buckets or max(64, lengths.count() // BUCKET_ROWS)
    u = u01(seed, F.col("doc_id"))
    rows = lengths.withColumns({"u": u, "bucket": F.floor(u * buckets).cast("int"), "size": F.col("n") + sep})
    totals = rows.groupBy("bucket").agg(F.sum("size").alias("total"))
    offsets = totals.withColumn("base", F.coalesce(F.sum("total").over(Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    inside = Window.partitionBy("bucket").orderBy("u", "doc_id").rowsBetween(Window.unboundedPreceding, -1)
    placed = rows.join(F.broadcast(offsets.select("bucket", "base")), "bucket").withColumn("start", F.col("base") + F.coalesce(F.sum("size").over(inside), F.lit(0)))
    end = F.col("start") + F.col("n")
    spans = placed.filter("n > 0").withColumn("seq_id", F.explode(F.sequence(F.floor(F.col("start") / ctx), F.floor((end - 1) / ctx))))
    return spans.select("seq_id", "doc_id", (F.greatest(F.col("start"), F.col("seq_id") * ctx) - F.col("start")).alias("doc_from"), (F.least(end, (F.col("seq_id") + 1) * ctx) - F.col("start")).alias("doc_to"))


def lr_multiplier(seen: Column, warm: float = 375e6, decay: float = 260e9, floor: float = 0.1) -> Column:
    """Linear warm-up, cosine from the end of it down to the floor at ``decay`` tokens, flat after."""
    along = F.least(F.lit(1.0), (seen - warm) / (decay - warm))
    return F.when(seen < warm, seen / warm).otherwise(floor + (1 - floor) * (1 + F.cos(F.pi() * along)) / 2)


def batch_tokens(seen: Column, full: float, ramp: float, start: float = 32e3) -> Column:
    return F.least(F.lit(full), start + (full - start) * seen / ramp)
