"""Quality filtering and re-sampling."""

from __future__ import annotations

from pyspark.sql import functions as F

from corpusloom.functions.hashing import slot_sql, u01, u01_sql
from corpusloom.functions.words import tokens_sql
from corpusloom.operators import quality as q
from corpusloom.operators import ranking
from corpusloom.plans.registering import Plans
from corpusloom.sources.tables import corpus_docs, corpus_sql, load
from corpusloom.session import written

P = Plans()
SLOTS = 1 << 10
SIZES = [1 << 8, 1 << 12, 1 << 16, 1 << 18]

WORDS = f"SELECT doc_id, unnest({tokens_sql('text')}) AS word FROM documents"
TF = f"SELECT doc_id, {slot_sql('word', SLOTS)} AS slot, count(*) AS tf FROM ({WORDS}) GROUP BY ALL"
SET = """
    SELECT doc_id, quality AS label, round(sum(count(*)) OVER () / 2.0 / sum(count(*)) OVER (PARTITION BY quality), 6) AS weight
    FROM documents JOIN labels USING (doc_id) GROUP BY doc_id, quality"""


def _steps_sql(steps: int, rate: float) -> str:
    """Chained gradient steps up to the weights w<steps>."""
    parts = [
        f"tf AS ({TF})",
        "totals AS (SELECT doc_id, sum(tf) AS total FROM tf GROUP BY doc_id)",
        f"inputs AS (SELECT doc_id, slot, tf / total AS x FROM tf JOIN totals USING (doc_id) UNION ALL SELECT doc_id, {q.BIAS}, 1.0 FROM totals)",
        f"train AS ({SET})",
        "known AS (SELECT doc_id, slot, x, label, weight FROM inputs JOIN train USING (doc_id))",
        f"total AS (SELECT sum(weight) AS total FROM known WHERE slot = {q.BIAS})",
        "w0 AS (SELECT DISTINCT slot, 0.0::DOUBLE AS w FROM known)",
    ]
    for i in range(steps):
        parts.append(f"p{i} AS (SELECT doc_id, 1 / (1 + exp(-sum(x * w))) AS score FROM known JOIN w{i} USING (slot) GROUP BY doc_id)")
        parts.append(f"g{i} AS (SELECT slot, sum(weight * (score - label) * x) AS g FROM known JOIN p{i} USING (doc_id) GROUP BY slot)")
        parts.append(f"w{i + 1} AS (SELECT slot, w - {rate} * g / total AS w FROM w{i} JOIN g{i} USING (slot), total)")
    return "WITH " + ",\n".join(parts)


def _docs(spark, sf_dir):
    return load(spark, sf_dir, "documents", ["doc_id", "text"])


def _train(spark, sf_dir):
    return q.training_set(load(spark, sf_dir, "documents", ["doc_id"]), load(spark, sf_dir, "labels"))


@P.query("qf_token_counts", f"SELECT doc_id, len({tokens_sql('text')}) AS n_tokens, len(list_distinct({tokens_sql('text')})) AS n_distinct FROM documents")
def qf_token_counts(spark, sf_dir):
    return q.token_counts(_docs(spark, sf_dir))


@P.query("qf_hashed_tf", f"SELECT doc_id, {slot_sql('word', q.FEATURES)} AS slot, count(*) AS tf FROM ({WORDS}) GROUP BY ALL")
def qf_hashed_tf(spark, sf_dir):
    return q.hashed_tf(_docs(spark, sf_dir))


@P.query("qf_collision_rate", f"WITH v AS (SELECT DISTINCT word FROM ({WORDS})) " + " UNION ALL ".join(f"SELECT {n}::BIGINT AS n_features, count(*) AS n_words, count(DISTINCT {slot_sql('word', n)}) AS n_slots, round(1 - count(DISTINCT {slot_sql('word', n)}) / count(*), 6) AS lost FROM v" for n in SIZES))
def qf_collision_rate(spark, sf_dir):
    return q.collision_rate(_docs(spark, sf_dir), SIZES)


@P.query("qf_training_set", SET)
def qf_training_set(spark, sf_dir):
    return _train(spark, sf_dir)


@P.query("qf_training_set_unfiltered", f"SELECT doc_id, CAST({corpus_sql()} <> 'crawl' AS INTEGER) AS label, round(count(*) OVER () / 2.0 / count(*) OVER (PARTITION BY {corpus_sql()} <> 'crawl'), 6) AS weight FROM documents")
def qf_training_set_unfiltered(spark, sf_dir):
    return q.training_set(corpus_docs(spark, sf_dir, "doc_id"), None, "unfiltered")


@P.query("qf_lr_steps", _steps_sql(3, 4.0) + " SELECT slot, round(w, 6) + 0.0 AS w FROM w3")
def qf_lr_steps(spark, sf_dir):
    w = q.logistic_steps(q.hashed_tf(_docs(spark, sf_dir), SLOTS), _train(spark, sf_dir))
    return w.select("slot", (F.round("w", 6) + F.lit(0.0)).alias("w"))


@P.query("qf_scores", _steps_sql(3, 4.0) + " SELECT doc_id, round(1 / (1 + exp(-sum(x * w))), 6) AS score FROM inputs JOIN w3 USING (slot) GROUP BY doc_id")
def qf_scores(spark, sf_dir):
    tf = q.hashed_tf(_docs(spark, sf_dir), SLOTS)
    return q.score_documents(tf, q.logistic_steps(tf, _train(spark, sf_dir))).select("doc_id", F.round("score", 6).alias("score"))


def _adam_sql(steps: int) -> str:
    """Chained steps of the published optimiser up to the state u<steps>."""
    c = q.ADAM
    parts = [_steps_sql(0, 0.0), "u0 AS (SELECT slot, w, 0.0::DOUBLE AS m, 0.0::DOUBLE AS v FROM w0)"]
    for i in range(steps):
        parts.append(f"p{i} AS (SELECT doc_id, 1 / (1 + exp(-sum(x * w))) AS score FROM known JOIN u{i} USING (slot) GROUP BY doc_id)")
        parts.append(f"g{i} AS (SELECT slot, sum(weight * (score - label) * x) / any_value(total) AS g FROM known JOIN p{i} USING (doc_id), total GROUP BY slot)")
        parts.append(f"n{i} AS (SELECT CASE WHEN sum(g * g) > {c.clip**2} THEN {c.clip} / sqrt(sum(g * g)) ELSE 1.0 END AS clip FROM g{i})")
        parts.append(f"s{i} AS (SELECT slot, w, {c.beta1}::DOUBLE * m + {1 - c.beta1}::DOUBLE * g * clip AS m, {c.beta2}::DOUBLE * v + {1 - c.beta2}::DOUBLE * g * g * clip * clip AS v FROM u{i} JOIN g{i} USING (slot), n{i})")
        parts.append(f"u{i + 1} AS (SELECT slot, w - {c.rate}::DOUBLE * (m / {1 - c.beta1 ** (i + 1)}::DOUBLE / (sqrt(v / {1 - c.beta2 ** (i + 1)}::DOUBLE) + {c.eps}::DOUBLE) + {c.decay}::DOUBLE * w) AS w, m, v FROM s{i})")
    return ",\n".join(parts)


@P.query("mx_adam_steps", _adam_sql(3) + " SELECT slot, round(w, 5) + 0.0 AS w FROM u3")
def mx_adam_steps(spark, sf_dir):
    """Three steps of the published optimiser on the classifier."""
    w = q.adam_steps(q.hashed_tf(_docs(spark, sf_dir), SLOTS), _train(spark, sf_dir))
    return w.select("slot", (F.round("w", 5) + F.lit(0.0)).alias("w"))


@P.query("qf_lr_ml")
def qf_lr_ml(spark, sf_dir):
    """Fit on the labels' even ids, score every document."""
    from pyspark.ml.functions import vector_to_array

    docs = _docs(spark, sf_dir).filter("trim(text) != ''")
    train = docs.join(_train(spark, sf_dir), "doc_id").filter(F.crc32(F.col("doc_id").cast("string")) % 2 == 0)
    scored = q.ml_pipeline().fit(train).transform(docs)
    return scored.select("doc_id", vector_to_array("probability")[1].alias("score"))


FIXED = f"SELECT doc_id, {corpus_sql()} AS corpus, {u01_sql(7, 'doc_id')} AS score FROM documents"


def _fixed(spark, sf_dir):
    """Stand-in scores from the id, which isolate retention from the model."""
    return corpus_docs(spark, sf_dir, "doc_id").withColumn("score", u01(7, F.col("doc_id")))


@P.query("qf_pareto_keep", f"WITH s AS ({FIXED}), d AS (SELECT doc_id, score, {u01_sql(42, 'doc_id')} AS u, pow(2 - score, -9.0) AS p_keep FROM s) SELECT doc_id, round(score, 6) AS score, round(u, 6) AS u, round(p_keep, 6) AS p_keep FROM d WHERE u < p_keep")
def qf_pareto_keep(spark, sf_dir):
    return q.pareto_keep(_fixed(spark, sf_dir)).select("doc_id", *[F.round(c, 6).alias(c) for c in ("score", "u", "p_keep")])


@P.query(
    "qf_alpha_grid",
    f"""WITH s AS ({FIXED}), h AS (
        SELECT least(floor(score * 100), 99) AS bin, count(*) FILTER (corpus = 'crawl') AS raw, count(*) FILTER (corpus = 'links') AS curated FROM s WHERE corpus IN ('crawl', 'links') GROUP BY 1),
    g AS (SELECT alpha, bin, curated, raw * pow(2 - (bin + 0.5) / 100, -alpha) AS weight FROM h, (SELECT unnest(generate_series(1, 12)) AS alpha)),
    d AS (SELECT alpha, abs(sum(weight) OVER u / sum(weight) OVER e - sum(curated) OVER u / sum(curated) OVER e) AS gap FROM g WINDOW e AS (PARTITION BY alpha), u AS (PARTITION BY alpha ORDER BY bin))
    SELECT alpha::INTEGER AS alpha, round(max(gap), 6) AS ks, round(sum(gap) / 100, 6) AS emd FROM d GROUP BY alpha""",
)
def qf_alpha_grid(spark, sf_dir):
    scored = _fixed(spark, sf_dir)
    return q.alpha_grid(scored.filter("corpus = 'crawl'"), scored.filter("corpus = 'links'"), list(range(1, 13)))


@P.query("qf_retention_report", f"WITH s AS ({FIXED}), d AS (SELECT corpus, least(floor(score * 10), 9)::BIGINT AS decile, pow(2 - score, -9.0) AS p, ({u01_sql(42, 'doc_id')} < pow(2 - score, -9.0))::INTEGER AS kept FROM s) SELECT corpus, decile, count(*) AS n, round(avg(p), 6) AS expected, round(avg(kept), 6) AS realised FROM d GROUP BY ALL")
def qf_retention_report(spark, sf_dir):
    return q.retention_report(_fixed(spark, sf_dir))


@P.query("bl_hard_threshold", f"WITH s AS ({FIXED}), k AS (SELECT count(*) AS n FROM s WHERE {u01_sql(42, 'doc_id')} < pow(2 - score, -9.0)) SELECT doc_id, round(score, 6) AS score FROM s QUALIFY row_number() OVER (ORDER BY score DESC, doc_id) <= (SELECT n FROM k)")
def bl_hard_threshold(spark, sf_dir):
    """Baseline: the same number of documents by score alone, cut where a histogram of the scores says."""
    scored = _fixed(spark, sf_dir).select("doc_id", "score")
    n = q.pareto_keep(scored).count()
    return ranking.best(scored, n).select("doc_id", F.round("score", 6).alias("score"))


SCORED = _steps_sql(3, 4.0) + ", fitted AS (SELECT doc_id, round(1 / (1 + exp(-sum(x * w))), 6) AS score FROM inputs JOIN w3 USING (slot) GROUP BY doc_id)"
SCORED_DOCS = SCORED + f", s AS (SELECT doc_id, {corpus_sql()} AS corpus, score FROM documents JOIN fitted USING (doc_id))"


def _scored(spark, sf_dir):
    """Documents with a word, their corpus and the fitted classifier's score."""
    return corpus_docs(spark, sf_dir, "doc_id").join(qf_scores(spark, sf_dir), "doc_id")


@P.query("qf_keep_by_classifier", SCORED_DOCS + f", d AS (SELECT doc_id, score, {u01_sql(42, 'doc_id')} AS u, pow(2 - score, -9.0) AS p_keep FROM s) SELECT doc_id, score, round(u, 6) AS u, round(p_keep, 6) AS p_keep FROM d WHERE u < p_keep")
def qf_keep_by_classifier(spark, sf_dir):
    """The filter as a whole: fit on the labels, score every document, keep by the heavy-tailed rule."""
    return q.pareto_keep(_scored(spark, sf_dir)).select("doc_id", "score", *[F.round(c, 6).alias(c) for c in ("u", "p_keep")])


@P.query("qf_retention_by_classifier", SCORED_DOCS + f", d AS (SELECT corpus, least(floor(score * 10), 9)::BIGINT AS decile, pow(2 - score, -9.0) AS p, ({u01_sql(42, 'doc_id')} < pow(2 - score, -9.0))::INTEGER AS kept FROM s) SELECT corpus, decile, count(*) AS n, round(avg(p), 6) AS expected, round(avg(kept), 6) AS realised FROM d GROUP BY ALL")
def qf_retention_by_classifier(spark, sf_dir):
    return q.retention_report(_scored(spark, sf_dir))


@P.query(
    "qf_alpha_by_classifier",
    SCORED_DOCS
    + """, h AS (
        SELECT least(floor(score * 100), 99) AS bin, count(*) FILTER (corpus = 'crawl') AS raw, count(*) FILTER (corpus = 'links') AS curated FROM s WHERE corpus IN ('crawl', 'links') GROUP BY 1),
    g AS (SELECT alpha, bin, curated, raw * pow(2 - (bin + 0.5) / 100, -alpha) AS weight FROM h, (SELECT unnest(generate_series(1, 12)) AS alpha)),
    d AS (SELECT alpha, abs(sum(weight) OVER u / sum(weight) OVER e - sum(curated) OVER u / sum(curated) OVER e) AS gap FROM g WINDOW e AS (PARTITION BY alpha), u AS (PARTITION BY alpha ORDER BY bin))
    SELECT alpha::INTEGER AS alpha, round(max(gap), 6) AS ks, round(sum(gap) / 100, 6) AS emd FROM d GROUP BY alpha""",
)
def qf_alpha_by_classifier(spark, sf_dir):
    """The exponent's grid on the classifier's scores of the crawl and of the link corpus."""
    scored = written(_scored(spark, sf_dir), "classifier_scores")
    return q.alpha_grid(scored.filter("corpus = 'crawl'"), scored.filter("corpus = 'links'"), list(range(1, 13)))


JUDGED = SCORED + ", j AS (SELECT quality, least(greatest(score, 1e-6), 1 - 1e-6) AS p FROM fitted JOIN labels USING (doc_id) WHERE quality IN (0, 1))"


def _judged(spark, sf_dir):
    """Labels with the classifier's score, as far from 0 and 1 as it is rounded to.  The labels are those it was fitted on."""
    labels = load(spark, sf_dir, "labels", ["doc_id", "quality"]).filter("quality IN (0, 1)")
    return qf_scores(spark, sf_dir).join(labels, "doc_id").select("quality", F.least(F.greatest("score", F.lit(1e-6)), F.lit(1 - 1e-6)).alias("p"))


@P.query("am_log_loss", JUDGED + " SELECT count(*) AS n, round(avg(-ln(CASE WHEN quality = 1 THEN p ELSE 1 - p END)), 6) AS log_loss FROM j")
def am_log_loss(spark, sf_dir):
    loss = -F.log(F.when(F.col("quality") == 1, F.col("p")).otherwise(1 - F.col("p")))
    return _judged(spark, sf_dir).agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(loss), 6).alias("log_loss"))


@P.query("am_confusion", JUDGED + " SELECT quality, (p >= 0.5)::INTEGER AS predicted, count(*) AS n FROM j GROUP BY ALL")
def am_confusion(spark, sf_dir):
    return _judged(spark, sf_dir).groupBy("quality", (F.col("p") >= 0.5).cast("int").alias("predicted")).agg(F.count(F.lit(1)).alias("n"))


QUERIES, ORACLES = P.queries, P.oracles
