"""Quality filter: hashed term frequencies, logistic regression, heavy-tailed retention."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpusloom.functions.hashing import slot, u01
from corpusloom.functions.words import tokens
from corpusloom.session import written

ALPHA, FEATURES = 9.0, 1 << 18
BIAS = -1


def token_counts(docs: DataFrame) -> DataFrame:
    own = tokens(F.col("text"))
    return docs.select("doc_id", F.size(own).cast("long").alias("n_tokens"), F.size(F.array_distinct(own)).cast("long").alias("n_distinct"))


def hashed_tf(docs: DataFrame, n_features: int = FEATURES, binary: bool = False) -> DataFrame:
    """doc_id, slot, tf.  Partial sums are formed where the text is read; only counts are shuffled."""
    counted = docs.select("doc_id", F.explode(tokens(F.col("text"))).alias("word")).groupBy("doc_id", slot(F.col("word"), n_features).alias("slot")).count()
    return counted.select("doc_id", "slot", (F.lit(1).cast("long") if binary else F.col("count")).alias("tf"))


def collision_rate(docs: DataFrame, sizes: list[int]) -> DataFrame:
    """n_features, distinct words and slots, and the share of words lost to collisions."""
    words = docs.select(F.explode(tokens(F.col("text"))).alias("word")).distinct()
    kept = words.agg(F.count(F.lit(1)).alias("words"), *[F.count_distinct(slot(F.col("word"), n)).alias(f"s{n}") for n in sizes])
    rows = F.explode(F.array(*[F.struct(F.lit(n).cast("long").alias("n_features"), F.col(f"s{n}").alias("n_slots")) for n in sizes]))
    return kept.select("words", rows.alias("r")).select("r.n_features", F.col("words").alias("n_words"), "r.n_slots", F.round(1 - F.col("r.n_slots") / F.col("words"), 6).alias("lost"))


def training_set(docs: DataFrame, labels: DataFrame, negatives: str = "labelled", balance: bool = True) -> DataFrame:
    """doc_id, label, weight.

    ``labelled``: labels as they are.  ``unfiltered``: curated collections are
    positive and the crawl is negative, as the corpus column says.
    """
    if negatives == "labelled":
        rows = docs.select("doc_id").join(labels.select("doc_id", F.col("quality").alias("label")), "doc_id")
    else:
        rows = docs.select("doc_id", (F.col("corpus") != "crawl").cast("int").alias("label"))
    counts = rows.groupBy("label").agg(F.count(F.lit(1)).alias("n"))
    total = counts.agg(F.sum("n").alias("total"), F.count(F.lit(1)).alias("classes"))
    weights = counts.join(F.broadcast(total)).select("label", (F.col("total") / (F.col("classes") * F.col("n")) if balance else F.lit(1.0)).alias("weight"))
    return rows.join(F.broadcast(weights), "label").select("doc_id", "label", F.round("weight", 6).alias("weight"))


def _inputs(tf: DataFrame) -> DataFrame:
    """doc_id, slot, x: term frequencies as shares of the document, and a bias."""
    totals = tf.groupBy("doc_id").agg(F.sum("tf").alias("total"))
    shares = tf.join(totals, "doc_id").select("doc_id", "slot", (F.col("tf") / F.col("total")).alias("x"))
    return shares.unionByName(totals.select("doc_id", F.lit(BIAS).cast("long").alias("slot"), F.lit(1.0).alias("x")))


def scores(weights: DataFrame, inputs: DataFrame) -> DataFrame:
    z = inputs.join(weights, "slot").groupBy("doc_id").agg(F.sum(F.col("x") * F.col("w")).alias("z"))
    return z.select("doc_id", (1 / (1 + F.exp(-F.col("z")))).alias("score"))


def logistic_steps(tf: DataFrame, train: DataFrame, steps: int = 3, rate: float = 4.0) -> DataFrame:
    """slot, w after full-batch gradient steps: each a join on the slot and a sum, so any engine gives the same."""
    inputs = written(_inputs(tf).join(train.select("doc_id", "label", "weight"), "doc_id"), "inputs")  # the text is read once, not in every step
    total = inputs.filter(F.col("slot") == BIAS).agg(F.sum("weight").alias("total"))
    weights = inputs.select("slot").distinct().withColumn("w", F.lit(0.0))
    for _ in range(steps):
        p = scores(weights, inputs.select("doc_id", "slot", "x"))
        pull = inputs.join(p, "doc_id").groupBy("slot").agg(F.sum(F.col("weight") * (F.col("score") - F.col("label")) * F.col("x")).alias("g"))
        weights = written(weights.join(pull, "slot").join(F.broadcast(total)).select("slot", (F.col("w") - rate * F.col("g") / F.col("total")).alias("w")), "weights")
    return weights


@dataclass(frozen=True)
class Adam:
    """Constants of the optimiser: moments, guard, cap of the gradient's norm, decay of the weights, step."""

    beta1: float = 0.9
    beta2: float = 0.95
    eps: float = 1e-8
    clip: float = 1.0
    decay: float = 0.1
    rate: float = 0.05


ADAM = Adam()


def adam_steps(tf: DataFrame, train: DataFrame, steps: int = 3, cfg: Adam = ADAM) -> DataFrame:
    """slot, w, m, v after full-batch steps with moments, the gradient's norm capped over all slots, and decay apart from the gradient."""
    inputs = written(_inputs(tf).join(train.select("doc_id", "label", "weight"), "doc_id"), "inputs")
    total = inputs.filter(F.col("slot") == BIAS).agg(F.sum("weight").alias("total"))
    state = inputs.select("slot").distinct().select("slot", *[F.lit(0.0).alias(c) for c in ("w", "m", "v")])
    for t in range(1, steps + 1):
        p = scores(state.select("slot", "w"), inputs.select("doc_id", "slot", "x"))
        pull = inputs.join(p, "doc_id").groupBy("slot").agg(F.sum(F.col("weight") * (F.col("score") - F.col("label")) * F.col("x")).alias("g"))
        g = written(pull.join(F.broadcast(total)).select("slot", (F.col("g") / F.col("total")).alias("g")), "gradient")
        square = g.agg(F.sum(F.col("g") * F.col("g"))).first()[0] or 0.0
        own = F.col("g") * F.lit(cfg.clip / math.sqrt(square) if square > cfg.clip**2 else 1.0)
        moved = state.join(g, "slot").select("slot", "w", (cfg.beta1 * F.col("m") + (1 - cfg.beta1) * own).alias("m"), (cfg.beta2 * F.col("v") + (1 - cfg.beta2) * own * own).alias("v"))
        step = F.col("m") / (1 - cfg.beta1**t) / (F.sqrt(F.col("v") / (1 - cfg.beta2**t)) + cfg.eps) + cfg.decay * F.col("w")
        state = written(moved.select("slot", (F.col("w") - cfg.rate * step).alias("w"), "m", "v"), "state")
    return state


def score_documents(tf: DataFrame, weights: DataFrame) -> DataFrame:
    """doc_id, score: probability of the curated class; slots never trained weigh nothing."""
    return scores(weights, _inputs(tf))


def ml_pipeline(n_features: int = FEATURES, reg: float = 0.01, max_iter: int = 20):
    """The same classifier as an ML pipeline, for fitting at scale (one aggregate a pass)."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import HashingTF, Tokenizer

    return Pipeline(stages=[Tokenizer(inputCol="text", outputCol="words"), HashingTF(inputCol="words", outputCol="features", numFeatures=n_features), LogisticRegression(labelCol="label", weightCol="weight", regParam=reg, maxIter=max_iter)])


def keep_probability(score: Column, alpha: float | Column = ALPHA) -> Column:
    """Chance that a Lomax draw exceeds one minus the score: (2 - s)^-alpha."""
    return F.pow(2 - score, -(alpha if isinstance(alpha, Column) else F.lit(float(alpha))))


def pareto_keep(scored: DataFrame, alpha: float = ALPHA, seed: int = 42) -> DataFrame:
    """Rows kept, with u and p_keep.  u depends on doc_id alone, so retries and partitioning change nothing."""
    return scored.withColumns({"u": u01(seed, F.col("doc_id")), "p_keep": keep_probability(F.col("score"), alpha)}).filter("u < p_keep")


def alpha_grid(raw: DataFrame, curated: DataFrame, alphas: list[int], bins: int = 100) -> DataFrame:
    """alpha, ks, emd: distance of the re-weighted raw scores to the curated ones, from two histograms."""
    bucket = F.least(F.floor(F.col("score") * bins), F.lit(bins - 1)).alias("bin")
    hist = raw.groupBy(bucket).agg(F.count(F.lit(1)).alias("raw")).join(curated.groupBy(bucket).agg(F.count(F.lit(1)).alias("curated")), "bin", "full")
    grid = hist.select("bin", F.coalesce("raw", F.lit(0)).alias("raw"), F.coalesce("curated", F.lit(0)).alias("curated"), F.explode(F.array(*[F.lit(a) for a in alphas])).alias("alpha"))
    from pyspark.sql import Window

    every = Window.partitionBy("alpha")
    upto = every.orderBy("bin")
    weight = F.col("raw") * F.pow(2 - (F.col("bin") + 0.5) / bins, -F.col("alpha"))
    gap = F.abs(F.sum("weight").over(upto) / F.sum("weight").over(every) - F.sum("curated").over(upto) / F.sum("curated").over(every))
    return grid.withColumn("weight", weight).withColumn("gap", gap).groupBy("alpha").agg(F.round(F.max("gap"), 6).alias("ks"), F.round(F.sum("gap") / bins, 6).alias("emd"))


def retention_report(scored: DataFrame, alpha: float = ALPHA, seed: int = 42, by: str = "corpus") -> DataFrame:
    """Expected and realised share kept by collection and score decile."""
    marked = scored.withColumns({"p": keep_probability(F.col("score"), alpha), "kept": (u01(seed, F.col("doc_id")) < keep_probability(F.col("score"), alpha)).cast("int"), "decile": F.least(F.floor(F.col("score") * 10), F.lit(9))})
    return marked.groupBy(by, "decile").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("p"), 6).alias("expected"), F.round(F.avg("kept"), 6).alias("realised"))
