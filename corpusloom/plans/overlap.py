"""Benchmark overlap, score comparison, published tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from corpusloom.functions.hashing import u01, u01_sql
from corpusloom.functions.words import grams_sql, plain_words_sql
from corpusloom.operators import overlap as o
from corpusloom.plans.registering import Plans
from corpusloom.sources.tables import load

P = Plans()
ITEMS = f"it AS (SELECT 'bench_' || item_id % 4 AS bench, CASE WHEN (item_id // 4) % 2 = 0 THEN 'dev' ELSE 'test' END AS split, item_id, {plain_words_sql('text')} AS words, len({plain_words_sql('text')}) AS n_words FROM benchmark)"
CHOSEN = "ch AS (SELECT bench, greatest(8, least(13, floor(quantile_cont(n_words, 0.05))))::INTEGER AS n FROM it GROUP BY bench)"


def _labels_sql(size: str = "n", keep: str = "true") -> str:
    return f"""WITH {ITEMS}, {CHOSEN}, own AS (SELECT it.*, n AS n0, {size} AS size_ FROM it JOIN ch USING (bench) WHERE {keep}),
    dw AS (SELECT doc_id, {plain_words_sql('text')} AS w FROM documents), sz AS (SELECT DISTINCT size_ FROM own),
    dg AS (SELECT doc_id, size_, unnest({grams_sql('w', 'size_')}) AS gram FROM dw, sz),
    ig AS (SELECT item_id, size_, unnest(list_distinct({grams_sql('words', 'size_')})) AS gram FROM own),
    f AS (SELECT item_id, count(*) AS n_hits, count(DISTINCT doc_id) AS n_docs FROM ig JOIN dg USING (size_, gram) GROUP BY item_id),
    lab AS (SELECT bench, split, item_id, size_ AS n, (n_hits IS NOT NULL)::INTEGER AS dirty, coalesce(n_hits, 0) AS n_hits, coalesce(n_docs, 0) AS n_docs FROM own LEFT JOIN f USING (item_id))"""


LAB = _labels_sql()
SCORES = f", sc AS (SELECT item_id, model, (u < p + 0.2 * dirty * big)::INTEGER AS score FROM (SELECT item_id, dirty, model, p, big, {u01_sql(42, 'item_id', 'model')} AS u FROM lab, (VALUES ('small', 0.6, 0), ('large', 0.7, 1)) m(model, p, big)))"
TABLE = SCORES + """, tb0 AS (SELECT bench, split, model, count(*) AS total, sum(dirty)::BIGINT AS dirty, round(avg(score), 6) AS all_score, round(avg(score) FILTER (dirty = 1), 6) AS dirty_score, round(avg(score) FILTER (dirty = 0), 6) AS clean_score FROM sc JOIN lab USING (item_id) GROUP BY ALL),
    tb AS (SELECT *, total - dirty AS clean, round(1 - dirty / total, 6) AS clean_share, round((clean_score - all_score) / all_score, 6) AS rel_plain, round(2 * (clean_score - all_score) / (clean_score + all_score), 6) AS rel_symmetric FROM tb0)"""


def _items(spark, sf_dir):
    return o.bench_items(load(spark, sf_dir, "benchmark"))


def _labels(spark, sf_dir, short="skip"):
    items = _items(spark, sf_dir)
    return o.label_overlap(load(spark, sf_dir, "documents", ["doc_id", "text"]), items, o.choose_n(items), short)


def _scores(labels):
    """Stand-in scores by item and model; dirty items are easier for the large one, so a difference must show."""
    each = labels.select("item_id", "dirty", F.explode(F.array(*[F.struct(F.lit(m).alias("model"), F.lit(p).alias("p"), F.lit(b).alias("big")) for m, p, b in (("small", 0.6, 0), ("large", 0.7, 1))])).alias("m"))
    return each.select("item_id", "m.model", (u01(42, F.col("item_id"), F.col("m.model")) < F.col("m.p") + 0.2 * F.col("dirty") * F.col("m.big")).cast("int").alias("score"))


def _table(spark, sf_dir):
    labels = _labels(spark, sf_dir)
    return o.overlap_table(_scores(labels), labels)


@P.query("ov_choose_n", f"WITH {ITEMS}, {CHOSEN} SELECT * FROM ch")
def ov_choose_n(spark, sf_dir):
    return o.choose_n(_items(spark, sf_dir))


@P.query("ov_choose_n_short", f"WITH {ITEMS} SELECT bench, greatest(2, least(13, floor(quantile_cont(least(n_words, 3 * (1 + item_id % 3)), 0.05))))::INTEGER AS n FROM it GROUP BY bench")
def ov_choose_n_short(spark, sf_dir):
    """Derived short items (3, 6 or 9 words) under the floor of synthetic tasks."""
    return o.choose_n(_items(spark, sf_dir).withColumn("n_words", F.least(F.col("n_words"), 3 * (1 + F.col("item_id") % 3))), low=2)


@P.query("ov_dirty", LAB + " SELECT * FROM lab")
def ov_dirty(spark, sf_dir):
    return _labels(spark, sf_dir)


@P.query("ov_dirty_whole_short", _labels_sql("least(n, n_words)::INTEGER") + " SELECT * FROM lab")
def ov_dirty_whole_short(spark, sf_dir):
    return _labels(spark, sf_dir, "whole")


@P.query("ov_dirty_ignore_short", _labels_sql(keep="n_words >= 8") + " SELECT * FROM lab")
def ov_dirty_ignore_short(spark, sf_dir):
    return _labels(spark, sf_dir, "ignore")


@P.query("ov_clean_subset", LAB + " SELECT bench, item_id FROM lab WHERE dirty = 0")
def ov_clean_subset(spark, sf_dir):
    return _labels(spark, sf_dir).filter("dirty = 0").select("bench", "item_id")


@P.query("ov_table", LAB + TABLE + " SELECT * FROM tb")
def ov_table(spark, sf_dir):
    return _table(spark, sf_dir)


@P.query("ov_rel_diff", LAB + TABLE + " SELECT bench, split, model, rel_plain, rel_symmetric FROM tb")
def ov_rel_diff(spark, sf_dir):
    return _table(spark, sf_dir).select("bench", "split", "model", "rel_plain", "rel_symmetric")


@P.query("ov_verdict", LAB + TABLE + " SELECT bench, split, model, CASE WHEN rel_plain IS NULL THEN 'unknown' WHEN rel_plain < -0.02 THEN 'over-fit' WHEN rel_plain < -0.01 THEN 'doubtful' WHEN rel_plain > 0.02 THEN 'easier items removed' ELSE 'no effect' END AS verdict FROM tb")
def ov_verdict(spark, sf_dir):
    return _table(spark, sf_dir).select("bench", "split", "model", o.verdict(F.col("rel_plain")).alias("verdict"))


@P.query("ov_points", LAB + TABLE + " SELECT bench, split, model, clean_share AS x, rel_symmetric AS y FROM tb")
def ov_points(spark, sf_dir):
    return _table(spark, sf_dir).select("bench", "split", "model", F.col("clean_share").alias("x"), F.col("rel_symmetric").alias("y"))


@P.query("ov_trend", LAB + TABLE + " SELECT model, round(corr(clean_share, rel_symmetric), 5) AS corr_, round(regr_slope(rel_symmetric, clean_share), 5) AS slope FROM tb WHERE rel_symmetric IS NOT NULL GROUP BY model")
def ov_trend(spark, sf_dir):
    t = _table(spark, sf_dir).filter("rel_symmetric IS NOT NULL")
    return t.groupBy("model").agg(F.round(F.corr("clean_share", "rel_symmetric"), 5).alias("corr_"), F.round(F.regr_slope("rel_symmetric", "clean_share"), 5).alias("slope"))


@P.query("ov_splits", LAB + " SELECT bench, round(avg(dirty) FILTER (split = 'dev'), 6) AS dev, round(avg(dirty) FILTER (split = 'test'), 6) AS test FROM lab GROUP BY bench")
def ov_splits(spark, sf_dir):
    return _labels(spark, sf_dir).groupBy("bench").pivot("split", ["dev", "test"]).agg(F.round(F.avg("dirty"), 6))


@P.query("ov_shift_by_model", LAB + TABLE + " SELECT bench, split, round(max(clean_score - all_score) FILTER (model = 'large') - max(clean_score - all_score) FILTER (model = 'small'), 6) AS gap FROM tb GROUP BY ALL")
def ov_shift_by_model(spark, sf_dir):
    t = _table(spark, sf_dir).withColumn("shift", F.col("clean_score") - F.col("all_score"))
    return t.groupBy("bench", "split").pivot("model", ["small", "large"]).agg(F.max("shift")).select("bench", "split", F.round(F.col("large") - F.col("small"), 6).alias("gap"))


@P.query("ov_review_queue", LAB + TABLE + " SELECT bench, split, model FROM tb WHERE rel_plain < -0.02 OR dirty / total > 0.5")
def ov_review_queue(spark, sf_dir):
    return _table(spark, sf_dir).filter("rel_plain < -0.02 OR dirty / total > 0.5").select("bench", "split", "model")


@P.query("ov_policy", LAB + TABLE + " SELECT bench, split, model, CASE WHEN clean < 3 THEN 'exclude' WHEN dirty / total > 0.5 THEN 'asterisk' ELSE 'report' END AS policy FROM tb")
def ov_policy(spark, sf_dir):
    return _table(spark, sf_dir).select("bench", "split", "model", F.when(F.col("clean") < 3, "exclude").when(F.col("dirty") / F.col("total") > 0.5, "asterisk").otherwise("report").alias("policy"))


@P.query("ov_letters_only", LAB.replace(r"[^\p{L}\p{N}]", r"[^\p{L}]") + " SELECT item_id, dirty, n_hits FROM lab")
def ov_letters_only(spark, sf_dir):
    """Digits ignored too, as spurious matches of symbol-insertion items come about."""
    from corpusloom.functions.words import plain_words

    only = r"[^\p{L}]"
    strip = F.array_join(plain_words(F.col("text"), only), " ").alias("text")
    items = o.bench_items(load(spark, sf_dir, "benchmark").select("item_id", strip))
    return o.label_overlap(load(spark, sf_dir, "documents", ["doc_id", "text"]).select("doc_id", strip), items, o.choose_n(items)).select("item_id", "dirty", "n_hits")


@P.query("ov_subset_shift", LAB + ", x AS (SELECT dirty, n_words FROM lab JOIN it USING (item_id)), v AS (SELECT DISTINCT n_words AS t FROM x) SELECT round(max(abs(d - c)), 6) AS ks FROM (SELECT t, (SELECT avg((n_words <= t)::INTEGER) FROM x WHERE dirty = 1) AS d, (SELECT avg((n_words <= t)::INTEGER) FROM x WHERE dirty = 0) AS c FROM v)")
def ov_subset_shift(spark, sf_dir):
    """Two-sample distance of the lengths of dirty and clean items."""
    from pyspark.sql import Window

    x = _labels(spark, sf_dir).join(_items(spark, sf_dir).select("item_id", "n_words"), "item_id")
    counts = x.groupBy("n_words").agg(F.sum("dirty").alias("d"), F.sum(1 - F.col("dirty")).alias("c"))
    upto, every = Window.orderBy("n_words"), Window.partitionBy()
    share = lambda x: F.try_divide(F.sum(x).over(upto), F.sum(x).over(every))  # noqa: E731  null where a side has no item
    gap = F.abs(share("d") - share("c"))
    return counts.select(gap.alias("gap")).agg(F.round(F.max("gap"), 6).alias("ks"))


@P.query("bl_prior_overlap", f"WITH {ITEMS}, dg AS (SELECT DISTINCT unnest({grams_sql('w', 8)}) AS gram FROM (SELECT {plain_words_sql('text')} AS w FROM documents)), ig AS (SELECT item_id, unnest({grams_sql('words', 8)}) AS gram FROM it) SELECT item_id, count(*) AS n, count(dg.gram) AS seen, round(count(dg.gram) / count(*), 6) AS share FROM ig LEFT JOIN dg USING (gram) GROUP BY item_id")
def bl_prior_overlap(spark, sf_dir):
    """Baseline: share of an item's 8-grams that occur anywhere in training."""
    from corpusloom.operators.contamination import document_grams, small

    asked = document_grams(load(spark, sf_dir, "benchmark"), 8, "item_id").select("item_id", "gram")
    seen = document_grams(load(spark, sf_dir, "documents", ["doc_id", "text"]), 8).join(small(asked.select("gram").distinct()), "gram", "left_semi").select("gram").distinct().withColumn("s", F.lit(1))
    out = asked.join(seen, "gram", "left").groupBy("item_id").agg(F.count(F.lit(1)).alias("n"), F.count("s").alias("seen"))
    return out.withColumn("share", F.round(F.col("seen") / F.col("n"), 6))


QUERIES, ORACLES = P.queries, P.oracles
