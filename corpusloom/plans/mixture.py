"""Mixtures, packing, schedules, training compute, study statistics, sampling, measures."""

from __future__ import annotations

from pyspark.sql import functions as F

from corpusloom.functions.hashing import u01, u01_sql
from corpusloom.functions.words import tokens, tokens_sql
from corpusloom.operators import mixture as m
from corpusloom.operators import quality, ranking, study
from corpusloom.plans.registering import Plans
from corpusloom.sources.tables import corpus_docs, corpus_sql, load

P = Plans()

# Published mixture (corpus, weight, billions of tokens, printed epochs).
MIX = [("crawl", 0.60, 410, 0.44), ("links", 0.22, 19, 2.9), ("books_a", 0.08, 12, 1.9), ("books_b", 0.08, 55, 0.43), ("encyclopedia", 0.03, 3, 3.4)]
# Published compute table (model, millions of parameters, billions of tokens, active fraction, printed FLOPs, printed PF-days).
MODELS = [
    ("enc-dec S", 60, 1000, 0.5, 1.80e20, 2.08), ("enc-dec B", 220, 1000, 0.5, 6.60e20, 7.64), ("enc-dec L", 770, 1000, 0.5, 2.31e21, 26.7), ("enc-dec 3B", 3000, 1000, 0.5, 9.00e21, 104.0), ("enc-dec 11B", 11000, 1000, 0.5, 3.30e22, 382.0),
    ("encoder A base", 109, 250, 1.0, 1.64e20, 1.89), ("encoder A large", 355, 250, 1.0, 5.33e20, 6.16), ("encoder B base", 125, 2000, 1.0, 1.50e21, 17.4), ("encoder B large", 355, 2000, 1.0, 4.26e21, 49.3),
    ("main 125M", 125, 300, 1.0, 2.25e20, 2.60), ("main 356M", 356, 300, 1.0, 6.41e20, 7.42), ("main 760M", 760, 300, 1.0, 1.37e21, 15.8), ("main 1.3B", 1320, 300, 1.0, 2.38e21, 27.5), ("main 2.7B", 2650, 300, 1.0, 4.77e21, 55.2), ("main 6.7B", 6660, 300, 1.0, 1.20e22, 139.0), ("main 13B", 12850, 300, 1.0, 2.31e22, 268.0), ("main largest", 174600, 300, 1.0, 3.14e23, 3640.0),
]
VOLUME = f"v AS (SELECT {corpus_sql()} AS corpus, sum(len({tokens_sql('text')}))::BIGINT AS tokens, count(*) AS n_docs FROM documents GROUP BY 1)"
WEIGHTS = "wt(corpus, weight) AS (VALUES " + ", ".join(f"('{c}', {w}::DOUBLE)" for c, w, _, _ in MIX) + ")"
PLAN = f"WITH {VOLUME}, {WEIGHTS}, pl AS (SELECT corpus, tokens, weight, round(weight * (SELECT 0.6::DOUBLE * sum(tokens) FROM v), 4) AS draw_tokens, round(weight * (SELECT 0.6::DOUBLE * sum(tokens) FROM v) / tokens, 6) AS epochs FROM v JOIN wt USING (corpus))"


def _docs(spark, sf_dir):
    return corpus_docs(spark, sf_dir, "doc_id", "text")


def _plan(spark, sf_dir, weights=None):
    volume = m.token_volume(_docs(spark, sf_dir))
    total = volume.agg(F.sum("tokens")).first()[0] or 0
    w = spark.createDataFrame([(c, x) for c, x, _, _ in MIX], "corpus string, weight double") if weights is None else volume.select("corpus", (F.col("tokens") / total).alias("weight"))
    return m.mixture_plan(volume, w, 0.6 * total)


@P.query("mx_volume", f"WITH {VOLUME} SELECT * FROM v")
def mx_volume(spark, sf_dir):
    return m.token_volume(_docs(spark, sf_dir))


@P.query("mx_epochs", PLAN + " SELECT * FROM pl")
def mx_epochs(spark, sf_dir):
    return _plan(spark, sf_dir)


@P.query("bl_proportional_mix", f"WITH {VOLUME} SELECT corpus, round(0.6::DOUBLE, 6) AS epochs FROM v")
def bl_proportional_mix(spark, sf_dir):
    """Baseline: weights in proportion to size give every collection the same epochs."""
    return _plan(spark, sf_dir, "size").select("corpus", "epochs")


@P.query("mx_epochs_published", "SELECT corpus, round(weight * 300 / tokens, 6) AS epochs, printed FROM (VALUES " + ", ".join(f"('{c}', {w}::DOUBLE, {t}, {e}::DOUBLE)" for c, w, t, e in MIX) + ") v(corpus, weight, tokens, printed)")
def mx_epochs_published(spark, sf_dir):
    rows = spark.createDataFrame(MIX, "corpus string, weight double, tokens int, printed double")
    return rows.select("corpus", F.round(F.col("weight") * 300 / F.col("tokens"), 6).alias("epochs"), "printed")


@P.query("mx_sample", PLAN + f", c AS (SELECT doc_id, (floor(epochs) + ({u01_sql(42, 'doc_id')} < epochs - floor(epochs))::INTEGER)::BIGINT AS k FROM (SELECT doc_id, {corpus_sql()} AS corpus FROM documents) JOIN pl USING (corpus)) SELECT doc_id, unnest(generate_series(1, k)) AS copy_no FROM c WHERE k > 0")
def mx_sample(spark, sf_dir):
    return m.sample_mixture(_docs(spark, sf_dir).select("doc_id", "corpus"), _plan(spark, sf_dir)).select("doc_id", "copy_no")


@P.query("mx_epoch_order", f"SELECT doc_id, epoch::INTEGER AS epoch, row_number() OVER (PARTITION BY epoch ORDER BY {u01_sql('o', 'doc_id', 'epoch')}, doc_id) AS place FROM documents, (VALUES (1), (2)) e(epoch)")
def mx_epoch_order(spark, sf_dir):
    rows = load(spark, sf_dir, "documents", ["doc_id"]).withColumn("epoch", F.explode(F.array(F.lit(1), F.lit(2)))).withColumn("u", u01("o", F.col("doc_id"), F.col("epoch")))
    return ranking.ranked(rows, ["epoch"], [F.col("u"), F.col("doc_id")], "place").drop("u")


def _pack_sql(ctx: int) -> str:
    return f"""WITH l AS (SELECT doc_id, len({tokens_sql('text')})::BIGINT AS n, {u01_sql(1, 'doc_id')} AS u FROM documents),
    s AS (SELECT doc_id, n, (sum(n + 1) OVER (ORDER BY u, doc_id ROWS UNBOUNDED PRECEDING) - n - 1)::BIGINT AS start FROM l),
    x AS (SELECT *, unnest(generate_series(start // {ctx}, (start + n - 1) // {ctx})) AS seq_id FROM s WHERE n > 0),
    pk AS (SELECT seq_id, doc_id, greatest(start, seq_id * {ctx}) - start AS doc_from, least(start + n, (seq_id + 1) * {ctx}) - start AS doc_to FROM x)"""


def _packed(spark, sf_dir, ctx):
    lengths = load(spark, sf_dir, "documents", ["doc_id", "text"]).select("doc_id", F.size(tokens(F.col("text"))).cast("long").alias("n"))
    return m.pack_sequences(lengths, ctx)


@P.query("mx_pack", _pack_sql(2048) + " SELECT * FROM pk")
def mx_pack(spark, sf_dir):
    return _packed(spark, sf_dir, 2048)


@P.query("mx_pack_short", _pack_sql(64) + " SELECT * FROM pk")
def mx_pack_short(spark, sf_dir):
    return _packed(spark, sf_dir, 64)


@P.query("mx_pack_tail", _pack_sql(2048) + " SELECT seq_id, doc_id FROM pk WHERE seq_id < (SELECT max(seq_id) FROM pk)")
def mx_pack_tail(spark, sf_dir):
    """The last, partial window dropped."""
    packed = _packed(spark, sf_dir, 2048)
    return packed.join(F.broadcast(packed.agg(F.max("seq_id").alias("last"))), F.col("seq_id") < F.col("last")).select("seq_id", "doc_id")


@P.query("mx_pack_stats", _pack_sql(2048) + " SELECT seq_id, count(*) AS n_docs, sum(doc_to - doc_from)::BIGINT AS used, round(sum(doc_to - doc_from) / 2048, 6) AS share FROM pk GROUP BY seq_id")
def mx_pack_stats(spark, sf_dir):
    return _packed(spark, sf_dir, 2048).groupBy("seq_id").agg(F.count(F.lit(1)).alias("n_docs"), F.sum(F.col("doc_to") - F.col("doc_from")).alias("used")).withColumn("share", F.round(F.col("used") / 2048, 6))


@P.query("bl_no_packing", f"SELECT sum(ceil(len({tokens_sql('text')}) / 2048))::BIGINT AS windows, round(sum(len({tokens_sql('text')})) / (2048 * sum(ceil(len({tokens_sql('text')}) / 2048))), 6) AS share FROM documents")
def bl_no_packing(spark, sf_dir):
    n = F.size(tokens(F.col("text")))
    return load(spark, sf_dir, "documents", ["text"]).agg(F.sum(F.ceil(n / 2048)).cast("long").alias("windows"), F.round(F.sum(n) / (2048 * F.sum(F.ceil(n / 2048))), 6).alias("share"))


@P.query("mx_lr_curve", "SELECT t AS tokens, round(CASE WHEN t < 375e6 THEN t / 375e6 ELSE 0.1 + 0.9 * (1 + cos(pi() * least(1.0, (t - 375e6) / (260e9 - 375e6)))) / 2 END, 6) AS lr FROM (SELECT i * 7500000000.0::DOUBLE AS t FROM range(0, 54) r(i))")
def mx_lr_curve(spark, sf_dir):
    t = spark.range(54).select((F.col("id") * 7.5e9).alias("tokens"))
    return t.withColumn("lr", F.round(m.lr_multiplier(F.col("tokens")), 6))


@P.query("mx_batch_ramp", "SELECT t AS tokens, round(least(3.2e6, 32e3 + (3.2e6 - 32e3) * t / 12e9), 2) AS batch FROM (SELECT i * 1000000000.0::DOUBLE AS t FROM range(0, 15) r(i))")
def mx_batch_ramp(spark, sf_dir):
    return spark.range(15).select((F.col("id") * 1e9).alias("tokens")).withColumn("batch", F.round(m.batch_tokens(F.col("tokens"), 3.2e6, 12e9), 2))


PUBLISHED = "m(model, p, t, a, flops, days) AS (VALUES " + ", ".join(f"('{n}', {p}::DOUBLE, {t}::DOUBLE, {a}::DOUBLE, {f!r}::DOUBLE, {d}::DOUBLE)" for n, p, t, a, f, d in MODELS) + ")"


@P.query("cp_flops", f"WITH {VOLUME}, {PUBLISHED}, r AS (SELECT *, p * 1e6 * tokens * 6 * a AS total, tokens / (t * 1e9) AS share FROM v, m) SELECT corpus, model, tokens, total / 1e12 AS tflops, total / 8.64e19 AS pf_days, abs(total / (flops * share) - 1) < 0.006 AS flops_match, abs(total / 8.64e19 / (days * share) - 1) < 0.006 AS days_match FROM r WHERE tokens > 0")
def cp_flops(spark, sf_dir):
    """Of each published model on each collection's tokens: parameters x tokens x 2 (multiply and add) x 3 (forward and backward) x active share, beside the printed figures for as many tokens.  Nothing is rounded, as many of these quotients end on a tie."""
    rows = spark.createDataFrame([(n, float(p), float(t), a, f, d) for n, p, t, a, f, d in MODELS], "model string, p double, t double, a double, flops double, days double")
    volume = _docs(spark, sf_dir).groupBy("corpus").agg(F.sum(F.size(tokens(F.col("text"))).cast("long")).alias("tokens"))
    total, share = F.col("p") * 1e6 * F.col("tokens") * 6 * F.col("a"), F.col("tokens") / (F.col("t") * 1e9)
    each = volume.filter("tokens > 0").crossJoin(F.broadcast(rows)).withColumns({"total": total, "share": share})
    return each.select("corpus", "model", "tokens", (F.col("total") / 1e12).alias("tflops"), (F.col("total") / 8.64e19).alias("pf_days"), (F.abs(F.col("total") / (F.col("flops") * F.col("share")) - 1) < 0.006).alias("flops_match"), (F.abs(F.col("total") / 8.64e19 / (F.col("days") * F.col("share")) - 1) < 0.006).alias("days_match"))


def _ttest_sql(equal: bool) -> str:
    se = "sqrt(((n - 1) * var + (n0 - 1) * v0) / (n + n0 - 2) * (1 / n + 1 / n0))" if equal else "sqrt(var / n + v0 / n0)"
    df = "(n + n0 - 2)::DOUBLE" if equal else "pow(var / n + v0 / n0, 2) / (pow(var / n, 2) / (n - 1) + pow(v0 / n0, 2) / (n0 - 1))"
    return f"WITH s AS (SELECT event_type AS grp, count(value) AS n, avg(value) AS mean, var_samp(value) AS var FROM events GROUP BY 1), c AS (SELECT n AS n0, mean AS m0, var AS v0 FROM s WHERE grp = 'error') SELECT grp, n, round(mean, 6) AS mean, round(var, 6) AS var, round((mean - m0) / {se}, 6) AS t, round({df}, 4) AS df FROM s, c WHERE grp <> 'error'"


@P.query("hs_ttest", _ttest_sql(True))
def hs_ttest(spark, sf_dir):
    return study.t_test(load(spark, sf_dir, "events", ["event_type", "value"]), "event_type", "value", "error")


@P.query("hs_welch", _ttest_sql(False))
def hs_welch(spark, sf_dir):
    return study.t_test(load(spark, sf_dir, "events", ["event_type", "value"]), "event_type", "value", "error", equal_var=False)


@P.query("hs_ttest_p")
def hs_ttest_p(spark, sf_dir):
    """With two-sided p values; SQL has no t distribution, so a test holds them against known tails."""
    return study.with_p(hs_ttest(spark, sf_dir))


BAND = study.t_quantile_sql("(m - 2)")


@P.query("hs_duration_band", f"WITH e AS (SELECT CAST(json_extract_string(props, '$.k') AS DOUBLE) + 1 AS size_, value FROM events), s AS (SELECT count(*) AS m, avg(ln(size_)) AS mx, regr_slope(value, ln(size_)) AS slope, regr_intercept(value, ln(size_)) AS icept, regr_sxx(value, ln(size_)) AS sxx, regr_syy(value, ln(size_)) AS syy, regr_sxy(value, ln(size_)) AS sxy FROM e), f AS (SELECT size_, count(*) AS n FROM e GROUP BY size_), l AS (SELECT size_, n, icept + slope * ln(size_) AS fit, {BAND} * sqrt((syy - sxy * sxy / sxx) / (m - 2) * (1 / m + pow(ln(size_) - mx, 2) / sxx)) AS half FROM f, s) SELECT size_, n, round(fit, 5) AS fit, round(fit - half, 5) AS lo, round(fit + half, 5) AS hi FROM l")
def hs_duration_band(spark, sf_dir):
    """Durations on the logarithm of size, with the 95 % band of the line."""
    e = load(spark, sf_dir, "events", ["value", "props"]).select("value", (F.get_json_object("props", "$.k").cast("double") + 1).alias("size_"))
    return study.log_line(e, "size_", "value")


HALF = f"CASE WHEN count(value) > 1 THEN {study.t_quantile_sql('(count(value) - 1)')} * sqrt(var_samp(value) / count(value)) END"


@P.query("hs_mean_ci", f"SELECT event_type AS grp, round(avg(value), 6) AS mean, round(avg(value) - {HALF}, 6) AS lo, round(avg(value) + {HALF}, 6) AS hi FROM events GROUP BY 1")
def hs_mean_ci(spark, sf_dir):
    return study.mean_ci(load(spark, sf_dir, "events", ["event_type", "value"]), "event_type", "value")


@P.query("hs_closest_length", "SELECT conv_id, turn FROM (SELECT a.conv_id, a.turn, row_number() OVER (PARTITION BY a.conv_id ORDER BY abs(length(a.text) - length(u.text)), a.turn) AS rn FROM conversations a JOIN (SELECT conv_id, text FROM conversations WHERE role = 'user' QUALIFY row_number() OVER (PARTITION BY conv_id ORDER BY turn) = 1) u USING (conv_id) WHERE a.role = 'assistant') WHERE rn = 1")
def hs_closest_length(spark, sf_dir):
    """Of a conversation's answers the one nearest in length to its first question."""
    c = load(spark, sf_dir, "conversations")
    first = c.filter("role = 'user'").groupBy("conv_id").agg(F.min_by(F.length("text"), "turn").alias("target"))
    gap = F.struct(F.abs(F.length("text") - F.col("target")), F.col("turn"))
    return c.filter("role = 'assistant'").join(first, "conv_id").groupBy("conv_id").agg(F.min_by("turn", gap).alias("turn"))


DIST = f"SELECT lang, unnest({tokens_sql('text')}) AS token FROM documents"


@P.query("sa_nucleus", f"WITH d AS (SELECT lang, token, count(*) AS n FROM ({DIST}) GROUP BY ALL), s AS (SELECT *, n / sum(n) OVER (PARTITION BY lang) AS share FROM d), b AS (SELECT *, sum(share) OVER (PARTITION BY lang ORDER BY n DESC, token ROWS UNBOUNDED PRECEDING) - share AS before FROM s) SELECT lang, count(*) AS support, round(sum(share), 6) AS mass FROM b WHERE before < 0.9 - 1e-12 GROUP BY lang")
def sa_nucleus(spark, sf_dir):
    words = load(spark, sf_dir, "documents", ["lang", "text"]).select("lang", F.explode(tokens(F.col("text"))).alias("token")).groupBy("lang", "token").agg(F.count(F.lit(1)).alias("n"))
    return study.nucleus(words).groupBy("lang").agg(F.count(F.lit(1)).alias("support"), F.round(F.sum("share"), 6).alias("mass"))


FOLDS = f"w AS (SELECT doc_id, {corpus_sql()} AS corpus, {u01_sql(7, 'doc_id')} AS score, unnest({tokens_sql('text')}) AS word FROM documents)"


def _loss_sql(train: str) -> str:
    return f"WITH {FOLDS}, c AS (SELECT word, count(*) AS k FROM w WHERE corpus = 'crawl' AND {train} GROUP BY word), t AS (SELECT sum(k) AS total, count(*) AS kinds FROM c), h AS (SELECT corpus, word, count(*) AS n FROM w WHERE corpus <> 'crawl' GROUP BY ALL) SELECT corpus, sum(n)::BIGINT AS n_words, round(sum(n * -ln((coalesce(k, 0) + 1) / (total + kinds + 1))) / sum(n), 6) AS nll FROM h LEFT JOIN c USING (word), t GROUP BY corpus"


def _losses(spark, sf_dir, kept):
    w = _docs(spark, sf_dir).withColumn("score", u01(7, F.col("doc_id"))).select("doc_id", "corpus", "score", F.explode(tokens(F.col("text"))).alias("word"))
    train = w.filter("corpus = 'crawl'")
    return study.unigram_loss(quality.pareto_keep(train) if kept else train, w.filter("corpus != 'crawl'"))


@P.query("bl_unfiltered_loss", _loss_sql("true"))
def bl_unfiltered_loss(spark, sf_dir):
    return _losses(spark, sf_dir, False)


@P.query("am_unigram_loss", _loss_sql(f"{u01_sql(42, 'doc_id')} < pow(2 - score, -9.0)"))
def am_unigram_loss(spark, sf_dir):
    return _losses(spark, sf_dir, True)


@P.query("ev_palindromes", f"SELECT word, reverse(word) = word AS trivial_ FROM (SELECT DISTINCT unnest({tokens_sql('text')}) AS word FROM benchmark)")
def ev_palindromes(spark, sf_dir):
    return load(spark, sf_dir, "benchmark").select(F.explode(tokens(F.col("text"))).alias("word")).distinct().withColumn("trivial_", F.reverse("word") == F.col("word"))


@P.query("ev_scramble_cycle", f"SELECT word, substring(word, k + 1) || substring(word, 1, k) AS cycled FROM (SELECT word, (1 + floor({u01_sql(3, 'word')} * (length(word) - 1)))::INTEGER AS k FROM (SELECT DISTINCT unnest({tokens_sql('text')}) AS word FROM benchmark) WHERE length(word) >= 5)")
def ev_scramble_cycle(spark, sf_dir):
    words = load(spark, sf_dir, "benchmark").select(F.explode(tokens(F.col("text"))).alias("word")).distinct().filter(F.length("word") >= 5)
    k = (1 + F.floor(u01(3, F.col("word")) * (F.length("word") - 1))).cast("int")
    return words.withColumn("k", k).select("word", F.concat(F.expr("substring(word, k + 1)"), F.expr("substring(word, 1, k)")).alias("cycled"))


@P.query("ev_arithmetic", f"SELECT id, digits, a, b, a + b AS plus, a - b AS minus, a * b AS times FROM (SELECT id, digits, floor({u01_sql('a', 'id', 'digits')} * pow(10, digits))::BIGINT AS a, floor({u01_sql('b', 'id', 'digits')} * pow(10, digits))::BIGINT AS b FROM (SELECT c_custkey AS id FROM customer), (VALUES (2), (3), (4), (5)) d(digits))")
def ev_arithmetic(spark, sf_dir):
    """Four items a customer, of two to five digits; operands are keyed by customer and digits."""
    rows = load(spark, sf_dir, "customer", ["c_custkey"]).withColumnRenamed("c_custkey", "id").withColumn("digits", F.explode(F.array(*[F.lit(d) for d in (2, 3, 4, 5)])))
    draw = lambda s: F.floor(u01(s, F.col("id"), F.col("digits")) * F.pow(F.lit(10.0), F.col("digits"))).cast("long")
    return rows.withColumns({"a": draw("a"), "b": draw("b")}).select("id", "digits", "a", "b", (F.col("a") + F.col("b")).alias("plus"), (F.col("a") - F.col("b")).alias("minus"), (F.col("a") * F.col("b")).alias("times"))


@P.query("ov_palindromes", f"SELECT item_id, word FROM (SELECT DISTINCT item_id, unnest({tokens_sql('text')}) AS word FROM benchmark) WHERE reverse(word) = word AND length(word) > 1")
def ov_palindromes(spark, sf_dir):
    """Words of each item that its reversal leaves as they are, so that the reversed-word task gives them away."""
    words = load(spark, sf_dir, "benchmark").select("item_id", F.explode(tokens(F.col("text"))).alias("word")).distinct()
    return words.filter((F.reverse("word") == F.col("word")) & (F.length("word") > 1))


def _words(spark, sf_dir, least: int):
    return load(spark, sf_dir, "benchmark").select(F.explode(tokens(F.col("text"))).alias("word")).distinct().filter(F.length("word") >= least)


def _words_sql(least: int) -> str:
    return f"(SELECT DISTINCT unnest({tokens_sql('text')}) AS word FROM benchmark)" + f" WHERE length(word) >= {least}"


@P.query("ev_scramble_reverse", f"SELECT word, reverse(word) AS reversed_ FROM {_words_sql(5)}")
def ev_scramble_reverse(spark, sf_dir):
    return _words(spark, sf_dir, 5).select("word", F.reverse("word").alias("reversed_"))


def _anagram_sql(keep: int) -> str:
    return f"SELECT word, substring(word, 1, {keep}) || string_agg(substring(word, i, 1), '' ORDER BY md5(word || ':' || i || ':anagram'), i) || right(word, {keep}) AS anagram FROM (SELECT word, unnest(range({keep} + 1, length(word) - {keep} + 1)) AS i FROM {_words_sql(2 * keep + 2)}) GROUP BY word"


def _anagram(spark, sf_dir, keep: int):
    """Letters between the first and the last ``keep`` in the order of a keyed hash."""
    drawn = f"array_sort(transform(sequence({keep} + 1, length(word) - {keep}), i -> struct(md5(concat(word, ':', i, ':anagram')), i, substring(word, i, 1) AS c)))"
    middle = F.array_join(F.expr(f"transform({drawn}, x -> x.c)"), "")
    return _words(spark, sf_dir, 2 * keep + 2).select("word", F.concat(F.substring("word", 1, keep), middle, F.expr(f"right(word, {keep})")).alias("anagram"))


@P.query("ev_scramble_anagram_ends", _anagram_sql(1))
def ev_scramble_anagram_ends(spark, sf_dir):
    return _anagram(spark, sf_dir, 1)


@P.query("ev_scramble_anagram_two", _anagram_sql(2))
def ev_scramble_anagram_two(spark, sf_dir):
    return _anagram(spark, sf_dir, 2)


#: Symbols that the insertion task draws from.
SYMBOLS = ".!?-/ "


@P.query("ev_scramble_insert", f"SELECT word, string_agg(substring(word, i, 1) || CASE WHEN i < length(word) THEN substring('{SYMBOLS}', 1 + (('0x' || substr(md5(word || ':' || i || ':insert'), 1, 13))::BIGINT % {len(SYMBOLS)})::INTEGER, 1) ELSE '' END, '' ORDER BY i) AS inserted FROM (SELECT word, unnest(range(1, length(word) + 1)) AS i FROM {_words_sql(5)}) GROUP BY word")
def ev_scramble_insert(spark, sf_dir):
    """A keyed symbol after every letter but the last; without them the word is back."""
    symbol = f"substring('{SYMBOLS}', cast(1 + cast(conv(substring(md5(concat(word, ':', i, ':insert')), 1, 13), 16, 10) AS bigint) % {len(SYMBOLS)} AS int), 1)"
    parts = F.expr(f"transform(sequence(1, length(word)), i -> concat(substring(word, i, 1), if(i < length(word), {symbol}, '')))")
    return _words(spark, sf_dir, 5).select("word", F.array_join(parts, "").alias("inserted"))


@P.query("ev_arith_composite", f"SELECT id, '(' || a || ' ' || substr('+-*', p, 1) || ' ' || b || ') ' || substr('+-*', q, 1) || ' ' || c AS expression, CASE q WHEN 1 THEN x + c WHEN 2 THEN x - c ELSE x * c END AS answer FROM (SELECT *, CASE p WHEN 1 THEN a + b WHEN 2 THEN a - b ELSE a * b END AS x FROM (SELECT p_partkey AS id, {', '.join(f'floor({u01_sql(t, "p_partkey")} * {m})::BIGINT + {z} AS {t}' for t, m, z in (('a', 9, 1), ('b', 9, 1), ('c', 9, 1), ('p', 3, 1), ('q', 3, 1)))} FROM part))")
def ev_arith_composite(spark, sf_dir):
    """An item a part: three digits from 1 to 9 and two operations, the first in brackets, keyed by the part."""
    rows = load(spark, sf_dir, "part", ["p_partkey"]).withColumnRenamed("p_partkey", "id")
    rows = rows.select("id", *[(F.floor(u01(t, F.col("id")) * m) + 1).cast("long").alias(t) for t, m in (("a", 9), ("b", 9), ("c", 9), ("p", 3), ("q", 3))])
    done = lambda op, x, y: f"CASE {op} WHEN 1 THEN {x} + {y} WHEN 2 THEN {x} - {y} ELSE {x} * {y} END"
    rows = rows.withColumn("x", F.expr(done("p", "a", "b")))
    return rows.select("id", F.expr("concat('(', a, ' ', substring('+-*', cast(p AS int), 1), ' ', b, ') ', substring('+-*', cast(q AS int), 1), ' ', c)").alias("expression"), F.expr(done("q", "x", "c")).alias("answer"))


@P.query("ev_cloze", r"SELECT item_id, regexp_extract(trim(text), '(\S+)$', 1) AS answer, regexp_replace(trim(text), '\S+$', '____') AS prompt FROM benchmark")
def ev_cloze(spark, sf_dir):
    t = F.trim("text")
    return load(spark, sf_dir, "benchmark").select("item_id", F.regexp_extract(t, r"(\S+)$", 1).alias("answer"), F.regexp_replace(t, r"\S+$", "____").alias("prompt"))


TURNS = "pr AS (SELECT p.conv_id, p.turn, {a} AS p, {b} AS g FROM conversations p JOIN conversations g ON g.conv_id = p.conv_id AND g.turn = p.turn + 1)".format(a=tokens_sql("p.text"), b=tokens_sql("g.text"))


@P.query("am_token_f1", f"WITH {TURNS}, a AS (SELECT conv_id, turn, w, count(*) AS c FROM (SELECT conv_id, turn, unnest(p) AS w FROM pr) GROUP BY ALL), b AS (SELECT conv_id, turn, w, count(*) AS c FROM (SELECT conv_id, turn, unnest(g) AS w FROM pr) GROUP BY ALL), m AS (SELECT conv_id, turn, sum(least(a.c, b.c)) AS same FROM a JOIN b USING (conv_id, turn, w) GROUP BY ALL) SELECT conv_id, turn, round(2 * coalesce(same, 0) / (len(p) + len(g)), 6) AS f1 FROM pr LEFT JOIN m USING (conv_id, turn)")
def am_token_f1(spark, sf_dir):
    """Multiset overlap of each turn's words with the next turn's."""
    c = load(spark, sf_dir, "conversations").select("conv_id", "turn", tokens(F.col("text")).alias("w"))
    pairs = c.join(c.select("conv_id", (F.col("turn") - 1).alias("turn"), F.col("w").alias("g")), ["conv_id", "turn"])
    side = lambda col, n: pairs.select("conv_id", "turn", F.explode(col).alias("x")).groupBy("conv_id", "turn", "x").agg(F.count(F.lit(1)).alias(n))
    same = side("w", "a").join(side("g", "b"), ["conv_id", "turn", "x"]).groupBy("conv_id", "turn").agg(F.sum(F.least("a", "b")).alias("same"))
    return pairs.join(same, ["conv_id", "turn"], "left").select("conv_id", "turn", F.round(2 * F.coalesce("same", F.lit(0)) / (F.size("w") + F.size("g")), 6).alias("f1"))


QUERIES, ORACLES = P.queries, P.oracles
