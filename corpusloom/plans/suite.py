"""Where overlap sits, text-pair measures, prompts, sampling, cohort, windows and file round trips."""

from __future__ import annotations

import math
import uuid
from collections import Counter

import pyarrow as pa
from pyspark.sql import Window
from pyspark.sql import functions as F

from corpusloom.functions.hashing import md5_int, md5_int_sql, u01, u01_sql
from corpusloom.functions.words import grams, grams_sql, plain_words, plain_words_sql, tokens, tokens_sql
from corpusloom.operators.contamination import small
from corpusloom.plans.measures import OPTIONS, _options
from corpusloom.plans.mixture import MODELS
from corpusloom.plans.overlap import LAB, TABLE, _table
from corpusloom.plans.registering import Plans
from corpusloom.session import shared_folder, ship
from corpusloom.sources.tables import load

P = Plans()
#: Words of a gram in the reports on places.
N = 8
#: Bits of the Bloom filter, and hashes of a gram.
BLOOM_BITS, BLOOM_HASHES = 1 << 22, 2
HITS = f"""WITH iw AS (SELECT item_id, {plain_words_sql('text')} AS w FROM benchmark), dw AS (SELECT doc_id, {plain_words_sql('text')} AS w FROM documents),
    ig AS (SELECT item_id, len(w) AS n_words, unnest(range(len({grams_sql('w', N)}))) AS pos, unnest({grams_sql('w', N)}) AS gram FROM iw),
    dx AS (SELECT doc_id, unnest(range(len(w))) AS at_, unnest(w) AS x FROM dw),
    dy AS (SELECT doc_id, at_, {" || ' ' || ".join(f"lead(x, {k}) OVER (PARTITION BY doc_id ORDER BY at_)" for k in range(N))} AS gram FROM dx),
    dg AS (SELECT * FROM dy WHERE gram IS NOT NULL),
    h AS (SELECT item_id, n_words, pos, doc_id, at_, gram FROM ig JOIN dg USING (gram))"""
CUT = "(2 * n_words // 3)"


def _once(words):
    """A list as a generated column: inlined into a lambda, it would be computed again for every gram."""
    return F.explode(F.array(words))


def _item_grams(spark, sf_dir):
    w = load(spark, sf_dir, "benchmark", ["item_id", "text"]).select("item_id", _once(plain_words(F.col("text"))).alias("w"))
    return w.select("item_id", F.size("w").alias("n_words"), F.posexplode(grams(F.col("w"), N)).alias("pos", "gram"))


def _doc_grams(spark, sf_dir, keep="true"):
    w = load(spark, sf_dir, "documents", ["doc_id", "text"]).filter(keep).select("doc_id", _once(plain_words(F.col("text"))).alias("w"))
    return w.select("doc_id", F.posexplode(grams(F.col("w"), N)).alias("at_", "gram"))


def _hits(spark, sf_dir):
    """item_id, n_words, pos, doc_id, at_, gram of every shared gram; the items' side is broadcast where a count finds it small."""
    items = _item_grams(spark, sf_dir)
    return _doc_grams(spark, sf_dir).join(small(items), "gram")


def _cut():
    return F.floor(2 * F.col("n_words") / 3)


@P.query("ov_match_parts", HITS + f" SELECT item_id, max((pos + {N} <= {CUT})::INTEGER) AS in_context, max((pos + {N} > {CUT})::INTEGER) AS in_answer FROM h GROUP BY item_id")
def ov_match_parts(spark, sf_dir):
    """Whether shared grams lie in the passage alone (first two thirds) or reach the answer."""
    return _hits(spark, sf_dir).groupBy("item_id").agg(F.max((F.col("pos") + N <= _cut()).cast("int")).alias("in_context"), F.max((F.col("pos") + N > _cut()).cast("int")).alias("in_answer"))


@P.query("am_false_flags", HITS + f", m AS (SELECT item_id, max((pos + {N} > {CUT})::INTEGER) AS leak FROM h GROUP BY item_id) SELECT count(*) AS flagged, round(1 - avg(leak), 6) AS rate FROM m")
def am_false_flags(spark, sf_dir):
    return ov_match_parts(spark, sf_dir).agg(F.count(F.lit(1)).alias("flagged"), F.round(1 - F.avg("in_answer"), 6).alias("rate"))


@P.query("ov_paired", HITS + f", d AS (SELECT item_id, doc_id, max((pos + {N} <= n_words // 2)::INTEGER) AS a, max((pos >= n_words // 2)::INTEGER) AS b FROM h GROUP BY ALL) SELECT item_id, sum(a)::BIGINT AS docs_left, sum(b)::BIGINT AS docs_right, sum(a * b)::BIGINT AS docs_both FROM d GROUP BY item_id")
def ov_paired(spark, sf_dir):
    """Halves of an item as two sides: documents with one side, and with both."""
    half = F.floor(F.col("n_words") / 2)
    d = _hits(spark, sf_dir).groupBy("item_id", "doc_id").agg(F.max((F.col("pos") + N <= half).cast("int")).alias("a"), F.max((F.col("pos") >= half).cast("int")).alias("b"))
    return d.groupBy("item_id").agg(F.sum("a").alias("docs_left"), F.sum("b").alias("docs_right"), F.sum(F.col("a") * F.col("b")).alias("docs_both"))


@P.query("ov_evidence", HITS + ", f AS (SELECT item_id, doc_id, min(at_) AS at_, arg_min(gram, at_) AS snippet, count(*) AS n_hits FROM h GROUP BY ALL), r AS (SELECT *, row_number() OVER (PARTITION BY item_id ORDER BY n_hits DESC, doc_id) AS k FROM f) SELECT item_id, doc_id, at_, snippet, n_hits, k FROM r WHERE k <= 3")
def ov_evidence(spark, sf_dir):
    """For each item the three documents that share most, with the first shared words, for inspection."""
    f = _hits(spark, sf_dir).groupBy("item_id", "doc_id").agg(F.min("at_").alias("at_"), F.min_by("gram", "at_").alias("snippet"), F.count(F.lit(1)).alias("n_hits"))
    return f.withColumn("k", F.row_number().over(Window.partitionBy("item_id").orderBy(F.desc("n_hits"), "doc_id"))).filter("k <= 3")


@P.query("ov_scope", HITS + f" SELECT item_id, 1 AS dirty_full, max(({u01_sql('scope', 'doc_id')} < 0.4)::INTEGER) AS dirty_sampled FROM h GROUP BY item_id")
def ov_scope(spark, sf_dir):
    """Dirty against all documents, and against the share that training reads."""
    read = (u01("scope", F.col("doc_id")) < 0.4).cast("int")
    return _hits(spark, sf_dir).groupBy("item_id").agg(F.lit(1).alias("dirty_full"), F.max(read).alias("dirty_sampled"))


def _bits(gram):
    return F.array(*[F.pmod(md5_int(F.concat(gram, F.lit(f"#{k}"))), F.lit(BLOOM_BITS)) for k in range(BLOOM_HASHES)])


BITS_SQL = "[" + ", ".join(f"{md5_int_sql(f"(gram || '#{k}')")} % {BLOOM_BITS}" for k in range(BLOOM_HASHES)) + "]"


@P.query("bl_bloom", HITS + f""", bits AS (SELECT DISTINCT unnest({BITS_SQL}) AS bit FROM dg), ib AS (SELECT item_id, pos, unnest({BITS_SQL}) AS bit FROM ig),
    hit AS (SELECT item_id, pos, count(*) AS k FROM ib SEMI JOIN bits USING (bit) GROUP BY ALL), b AS (SELECT DISTINCT item_id FROM hit WHERE k = {BLOOM_HASHES}), e AS (SELECT DISTINCT item_id FROM h)
    SELECT item_id, (item_id IN (FROM b))::INTEGER AS bloom_dirty, (item_id IN (FROM e))::INTEGER AS exact_dirty FROM benchmark""")
def bl_bloom(spark, sf_dir):
    """The predecessor's overlap by a Bloom filter of the training grams; false positives show against the exact join.

    The filter is a table of its set bits; its size is a parameter and only the bits of the items' grams leave the scan.
    """
    items, docs = _item_grams(spark, sf_dir), _doc_grams(spark, sf_dir)
    asked = items.select("item_id", "pos", F.explode(_bits(F.col("gram"))).alias("bit"))
    bits = docs.select(F.explode(_bits(F.col("gram"))).alias("bit")).join(small(asked.select("bit").distinct()), "bit", "left_semi").distinct()
    found = asked.join(bits, "bit", "left_semi").groupBy("item_id", "pos").count().filter(F.col("count") == BLOOM_HASHES).select("item_id", F.lit(1).alias("bloom_dirty")).distinct()
    exact = _hits(spark, sf_dir).select("item_id", F.lit(1).alias("exact_dirty")).distinct()
    return load(spark, sf_dir, "benchmark", ["item_id"]).join(found, "item_id", "left").join(exact, "item_id", "left").fillna(0)


#: Unseen grams that pass the sized filter, at most; from it the hashes of a gram and the bits a gram.
BLOOM_RATE = 0.001
SIZED_HASHES, BITS_PER_GRAM = math.ceil(-math.log2(BLOOM_RATE)), math.ceil(-math.log(BLOOM_RATE) / math.log(2) ** 2)


def _sized_bits(gram, m):
    """Places of a gram's bits among m, from two halves of one md5."""
    a, b = (F.conv(F.substring(F.md5(gram), at, 13), 16, 10).cast("long") for at in (1, 14))
    return F.array(*[F.pmod(a + F.lit(k) * b, F.lit(m)) for k in range(SIZED_HASHES)])


SIZED_SQL = "[" + ", ".join(f"({md5_int_sql('gram')} + {k} * ('0x' || substr(md5(gram), 14, 13))::BIGINT) % m" for k in range(SIZED_HASHES)) + "]"


@P.query("bl_bloom_sized", HITS + f""", c AS (SELECT greatest(count(*), 1) * {BITS_PER_GRAM} AS m FROM dg), bits AS (SELECT DISTINCT unnest({SIZED_SQL}) AS bit FROM dg, c), ib AS (SELECT item_id, pos, unnest({SIZED_SQL}) AS bit FROM ig, c),
    hit AS (SELECT item_id, pos, count(*) AS k FROM ib SEMI JOIN bits USING (bit) GROUP BY ALL), a AS (SELECT item_id, count(*) AS n_grams FROM ig GROUP BY item_id),
    b AS (SELECT item_id, count(*) AS bloom_grams FROM hit WHERE k = {SIZED_HASHES} GROUP BY item_id), e AS (SELECT item_id, count(DISTINCT pos) AS exact_grams FROM h GROUP BY item_id)
    SELECT item_id, coalesce(n_grams, 0) AS n_grams, coalesce(bloom_grams, 0) AS bloom_grams, coalesce(exact_grams, 0) AS exact_grams, (bloom_grams IS NOT NULL)::INTEGER AS bloom_dirty, (exact_grams IS NOT NULL)::INTEGER AS exact_dirty
    FROM benchmark LEFT JOIN a USING (item_id) LEFT JOIN b USING (item_id) LEFT JOIN e USING (item_id)""")
def bl_bloom_sized(spark, sf_dir):
    """Overlap by a Bloom filter whose bits follow the counted training grams, so BLOOM_RATE holds at any size; grams and items beside the exact join."""
    n_words = F.size(plain_words(F.col("text")))
    counted = load(spark, sf_dir, "documents", ["text"]).agg(F.sum(F.greatest(n_words - N + 1, F.lit(0)).cast("long"))).first()[0]
    m = max(counted or 0, 1) * BITS_PER_GRAM
    items, docs = _item_grams(spark, sf_dir), _doc_grams(spark, sf_dir)
    asked = items.select("item_id", "pos", F.explode(_sized_bits(F.col("gram"), m)).alias("bit"))
    bits = docs.select(F.explode(_sized_bits(F.col("gram"), m)).alias("bit")).join(small(asked.select("bit").distinct()), "bit", "left_semi").distinct()
    found = asked.join(bits, "bit", "left_semi").groupBy("item_id", "pos").count().filter(F.col("count") == SIZED_HASHES).groupBy("item_id").agg(F.count(F.lit(1)).alias("bloom_grams"))
    exact = _hits(spark, sf_dir).select("item_id", "pos").distinct().groupBy("item_id").agg(F.count(F.lit(1)).alias("exact_grams"))
    out = load(spark, sf_dir, "benchmark", ["item_id"]).join(items.groupBy("item_id").agg(F.count(F.lit(1)).alias("n_grams")), "item_id", "left").join(found, "item_id", "left").join(exact, "item_id", "left").fillna(0)
    return out.withColumns({f"{x}_dirty": (F.col(f"{x}_grams") > 0).cast("int") for x in ("bloom", "exact")})


PAIRS = f"c AS (SELECT conv_id, turn, conv_id % 4 AS task, {tokens_sql('text')} AS cand, lead({tokens_sql('text')}) OVER (PARTITION BY conv_id ORDER BY turn) AS ref FROM conversations), tp AS (SELECT * FROM c WHERE ref IS NOT NULL)"


def _text_pairs(spark, sf_dir):
    """Each turn as a candidate for the next turn of its conversation."""
    c = load(spark, sf_dir, "conversations", ["conv_id", "turn", "text"]).select("conv_id", "turn", (F.col("conv_id") % 4).alias("task"), tokens(F.col("text")).alias("cand"))
    return c.withColumn("ref", F.lead("cand").over(Window.partitionBy("conv_id").orderBy("turn"))).filter("ref IS NOT NULL")


def _side_sql(name: str, words: str) -> str:
    parts = " UNION ALL ".join(f"SELECT conv_id, turn, task, {n} AS n, unnest({grams_sql(words, n)}) AS gram FROM tp" for n in range(1, 5))
    return f"{name} AS (SELECT conv_id, turn, task, n, gram, count(*) AS c FROM ({parts}) GROUP BY ALL)"


def clipped_grams(batches):
    """By task and n: grams of the candidates, those that the references have too (clipped), and both sides' words.  A turn's grams stay in its task."""
    for batch in batches:
        sums = {}
        for task, cand, ref in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            for n in range(1, 5):
                a, b = (Counter(zip(*(words[k:] for k in range(n)), strict=False)) for words in (cand, ref))
                own = sums.setdefault((task, n), [0, 0, 0, 0])
                for k, more in enumerate((sum(min(c, b[g]) for g, c in a.items()), a.total(), len(cand), len(ref))):
                    own[k] += more
        rows = [(*key, *own) for key, own in sums.items()]
        kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kind) for k, kind in enumerate(kinds)], ["task", "n", "hit", "total", "lc", "lr"])


@P.query("am_bleu", f"""WITH {PAIRS}, {_side_sql('ca', 'cand')}, {_side_sql('re', 'ref')},
    m AS (SELECT ca.task, ca.n, sum(least(ca.c, coalesce(re.c, 0))) + 1 AS hit, sum(ca.c) + 1 AS total FROM ca LEFT JOIN re USING (conv_id, turn, n, gram) GROUP BY ALL),
    l AS (SELECT task, sum(len(cand)) AS lc, sum(len(ref)) AS lr FROM tp GROUP BY task)
    SELECT task, round(any_value(least(1.0::DOUBLE, exp(1 - lr / lc))), 6) AS brevity, round(any_value(least(1.0::DOUBLE, exp(1 - lr / lc))) * exp(avg(ln(hit / total))), 6) AS bleu FROM m JOIN l USING (task) GROUP BY task""")
def am_bleu(spark, sf_dir):
    """Corpus-level n-gram precision of one to four words, clipped, plus one in both counts, times the brevity penalty."""
    ship(spark)
    counts = _text_pairs(spark, sf_dir).select("task", "cand", "ref").mapInArrow(clipped_grams, "task long, n int, hit long, total long, lc long, lr long")
    m = counts.groupBy("task", "n").agg((F.sum("hit") + 1).alias("hit"), (F.sum("total") + 1).alias("total"), F.sum("lc").alias("lc"), F.sum("lr").alias("lr"), F.sum("total").alias("any_")).filter("any_ > 0")
    brevity = F.least(F.lit(1.0), F.exp(1 - F.max(F.col("lr") / F.col("lc"))))
    return m.groupBy("task").agg(F.round(brevity, 6).alias("brevity"), F.round(brevity * F.exp(F.avg(F.ln(F.col("hit") / F.col("total")))), 6).alias("bleu"))


@P.query("am_exact_match", f"WITH p AS (SELECT turn, array_to_string({plain_words_sql('text')}, ' ') AS a, array_to_string({plain_words_sql("CASE WHEN conv_id % 3 = 0 THEN text || ' also' ELSE '- ' || text || '!' END")}, ' ') AS b FROM conversations) SELECT turn, round(avg((a = b)::INTEGER), 6) AS exact_match FROM p GROUP BY turn")
def am_exact_match(spark, sf_dir):
    """Equality after normalising; references are the answers with other marks, with a word more in each third conversation."""
    ref = F.when(F.col("conv_id") % 3 == 0, F.concat("text", F.lit(" also"))).otherwise(F.concat(F.lit("- "), "text", F.lit("!")))
    same = F.array_join(plain_words(F.col("text")), " ") == F.array_join(plain_words(ref), " ")
    return load(spark, sf_dir, "conversations", ["conv_id", "turn", "text"]).groupBy("turn").agg(F.round(F.avg(same.cast("int")), 6).alias("exact_match"))


@P.query("am_f1_answers", f"WITH {OPTIONS} SELECT round(2 * count(*) FILTER (cond > uncond AND option_ = item_id % 4) / (count(*) FILTER (cond > uncond) + count(*) FILTER (option_ = item_id % 4)), 6) AS f1 FROM o")
def am_f1_answers(spark, sf_dir):
    """F1 pooled over all answers."""
    said, gold = F.col("cond") > F.col("uncond"), F.col("option_") == F.col("item_id") % 4
    return _options(spark, sf_dir).agg(F.round(2 * F.count_if(said & gold) / (F.count_if(said) + F.count_if(gold)), 6).alias("f1"))


@P.query("am_recompose", LAB + TABLE + " SELECT bench, split, model, (abs((dirty * coalesce(dirty_score, 0) + clean * coalesce(clean_score, 0)) / total - all_score) < 0.0001)::INTEGER AS holds FROM tb")
def am_recompose(spark, sf_dir):
    """Dirty and clean scores, weighted by their items, give the score on all."""
    part = lambda s: F.col(s) * F.coalesce(f"{s}_score", F.lit(0))
    return _table(spark, sf_dir).select("bench", "split", "model", (F.abs((part("dirty") + part("clean")) / F.col("total") - F.col("all_score")) < 0.0001).cast("int").alias("holds"))


LOSS = f"""WITH t AS (SELECT doc_id % 5 = 0 AS held, unnest({tokens_sql('text')}) AS w FROM documents), c AS (SELECT held, w, count(*) AS n FROM t GROUP BY ALL),
    tr AS (SELECT w, n AS m FROM c WHERE NOT held), z AS (SELECT sum(m) + count(*) + 1 AS z FROM tr),
    l AS (SELECT held, sum(n * -ln((coalesce(m, 0) + 1) / z)) / sum(n) AS loss FROM c LEFT JOIN tr USING (w), z GROUP BY held)"""


def _losses(spark, sf_dir):
    """Unigram loss, one added to each count, on the documents learned from and on the held-out fifth."""
    t = load(spark, sf_dir, "documents", ["doc_id", "text"]).select((F.col("doc_id") % 5 == 0).alias("held"), F.explode(tokens(F.col("text"))).alias("w"))
    c = t.groupBy("w").agg(F.count_if(~F.col("held")).alias("m"), F.count_if("held").alias("h"))
    total = c.agg(F.sum("m") + F.count_if(F.col("m") > 0) + 1).first()[0] or 1
    ll = -F.ln((F.col("m") + 1) / F.lit(float(total)))
    return c.agg((F.sum(F.col("m") * ll) / F.sum("m")).alias("train"), (F.sum(F.col("h") * ll) / F.sum("h")).alias("valid"))


@P.query("am_generalisation_gap", LOSS + " SELECT round(max(loss) FILTER (NOT held), 6) AS train, round(max(loss) FILTER (held), 6) AS valid, round(max(loss) FILTER (held) - max(loss) FILTER (NOT held), 6) AS gap FROM l")
def am_generalisation_gap(spark, sf_dir):
    return _losses(spark, sf_dir).select(F.round("train", 6).alias("train"), F.round("valid", 6).alias("valid"), F.round(F.col("valid") - F.col("train"), 6).alias("gap"))


@P.query("am_perplexity", LOSS + " SELECT round(exp(max(loss) FILTER (held)), 3) AS perplexity FROM l")
def am_perplexity(spark, sf_dir):
    return _losses(spark, sf_dir).select(F.round(F.exp("valid"), 3).alias("perplexity"))


@P.query("cp_pfdays", f"SELECT lang, model, tokens, 6 * active * params * tokens * 1e6 / 8.64e19 AS pf_days FROM (SELECT lang, sum(len({tokens_sql('text')}))::BIGINT AS tokens FROM documents GROUP BY lang), (VALUES " + ", ".join(f"('{m}', {p}::DOUBLE, {a}::DOUBLE)" for m, p, _, a, _, _ in MODELS) + ") v(model, params, active)")
def cp_pfdays(spark, sf_dir):
    """Petaflop/s-days of one pass of each published model over each language's tokens."""
    rows = spark.createDataFrame([(m, float(p), float(a)) for m, p, _, a, _, _ in MODELS], "model string, params double, active double")
    volume = load(spark, sf_dir, "documents", ["lang", "text"]).groupBy("lang").agg(F.sum(F.size(tokens(F.col("text"))).cast("long")).alias("tokens"))
    return volume.crossJoin(F.broadcast(rows)).select("lang", "model", "tokens", (6 * F.col("active") * F.col("params") * F.col("tokens") * 1e6 / 8.64e19).alias("pf_days"))


P.shared_sql("ev_render", "SELECT item_id, concat('Passage: ', text, chr(10), 'Answer:') AS prompt FROM {benchmark}")

KSHOT = f"WITH r AS (SELECT item_id, item_id % 4 AS task, text, row_number() OVER (PARTITION BY item_id % 4 ORDER BY {u01_sql('shots', 'item_id')}) AS k FROM benchmark), p AS (SELECT * FROM r WHERE k <= 3), j AS (SELECT b.item_id, b.text, p.item_id AS d, p.text AS demo, row_number() OVER (PARTITION BY b.item_id ORDER BY p.k) AS s FROM benchmark b JOIN p ON p.task = b.item_id % 4 AND p.item_id <> b.item_id)"


@P.query("ev_kshot", KSHOT + " SELECT item_id, string_agg(demo, chr(10) ORDER BY s) || chr(10) || any_value(text) AS prompt FROM j WHERE s <= 2 GROUP BY item_id")
def ev_kshot(spark, sf_dir):
    """Two demonstrations: the first of a task's keyed order that are not the item itself, so three an order are enough for all."""
    items = load(spark, sf_dir, "benchmark", ["item_id", "text"]).withColumn("task", F.col("item_id") % 4)
    keyed = items.select("task", F.struct(u01("shots", F.col("item_id")).alias("u"), "item_id", "text").alias("x"))
    pool = keyed.withColumn("k", F.row_number().over(Window.partitionBy("task").orderBy("x"))).filter("k <= 3").groupBy("task").agg(F.array_sort(F.collect_list("x")).alias("pool"))
    shots = F.slice(F.filter("pool", lambda x: x["item_id"] != F.col("item_id")), 1, 2)
    return items.join(F.broadcast(pool), "task").filter(F.size(shots) > 0).select("item_id", F.concat_ws("\n", F.array_join(F.transform(shots, lambda x: x["text"]), "\n"), "text").alias("prompt"))


P.shared_sql("ev_problem", "SELECT conv_id, count(*) AS n_turns, min(CASE WHEN length(text) % 5 <> 0 THEN 1 ELSE 0 END) AS solved FROM {conversations} GROUP BY conv_id")
P.shared_sql("ev_suite_avg", "SELECT avg_group AS suite, round(avg(score), 6) AS score FROM (SELECT event_type AS task, CASE WHEN event_type IN ('view', 'click') THEN 'browse' ELSE 'act' END AS avg_group, avg(value) AS score FROM {events} GROUP BY event_type) t GROUP BY avg_group")


@P.query("ev_multi_ref", f"WITH {PAIRS}, f AS (SELECT conv_id, turn, len(list_intersect(cand, ref)) * 2.0::DOUBLE / greatest(len(list_distinct(cand)) + len(list_distinct(ref)), 1) AS f1 FROM tp) SELECT conv_id, round(max(f1), 6) AS best FROM f GROUP BY conv_id")
def ev_multi_ref(spark, sf_dir):
    """Of several acceptable answers the one that matches best counts (word sets)."""
    words = F.size(F.array_distinct("cand")) + F.size(F.array_distinct("ref"))
    f1 = 2.0 * F.size(F.array_intersect("cand", "ref")) / F.greatest(words, F.lit(1))
    return _text_pairs(spark, sf_dir).groupBy("conv_id").agg(F.round(F.max(f1), 6).alias("best"))


@P.query("sa_draw", f"WITH o AS (SELECT item_id, k, {u01_sql('w', 'item_id', 'k')} AS p FROM benchmark, (SELECT unnest(range(6)) AS k)), c AS (SELECT item_id, k, sum(p) OVER (PARTITION BY item_id ORDER BY k) AS hi, sum(p) OVER (PARTITION BY item_id) AS z FROM o) SELECT item_id, min(k) AS drawn FROM c WHERE hi > {u01_sql('draw', 'item_id')} * z GROUP BY item_id")
def sa_draw(spark, sf_dir):
    """One token of each distribution: the first whose running total passes a keyed uniform."""
    o = load(spark, sf_dir, "benchmark", ["item_id"]).withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(5)))).withColumn("p", u01("w", F.col("item_id"), F.col("k")))
    w = Window.partitionBy("item_id")
    c = o.select("item_id", "k", F.sum("p").over(w.orderBy("k").rowsBetween(Window.unboundedPreceding, 0)).alias("hi"), F.sum("p").over(w).alias("z"))
    return c.filter(F.col("hi") > u01("draw", F.col("item_id")) * F.col("z")).groupBy("item_id").agg(F.min("k").alias("drawn"))


P.shared_sql("sa_truncate", "SELECT conv_id, turn, substr(text, 1, CASE WHEN position('.' IN text) > 0 THEN position('.' IN text) - 1 ELSE length(text) END) AS cut FROM {conversations}")
P.shared_sql("hs_cohort", "SELECT user_id % 3 AS group_, count(*) AS n, sum(CASE WHEN user_id % 9 = 0 THEN 1 ELSE 0 END) AS excluded, sum(seen) AS seen_before FROM (SELECT user_id, max(CASE WHEN event_type = 'error' THEN 1 ELSE 0 END) AS seen FROM {events} GROUP BY user_id) t GROUP BY user_id % 3")


@P.query("sc_vector_cosine", "SELECT a.vec_id, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 5) AS cosine FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")
def sc_vector_cosine(spark, sf_dir):
    e = load(spark, sf_dir, "embeddings", ["vec_id", "embedding"]).select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda p, q: p * q), F.lit(0.0), lambda s, v: s + v)
    return e.join(e.select((F.col("vec_id") - 1).alias("vec_id"), F.col("x").alias("y")), "vec_id").select("vec_id", F.round(dot("x", "y") / F.sqrt(dot("x", "x") * dot("y", "y")), 5).alias("cosine"))


@P.query("sm_sliding", "SELECT time_bucket(INTERVAL 30 MINUTE, ts) - k * INTERVAL 30 MINUTE AS start_, event_type, count(*) AS n FROM events, (SELECT unnest(range(4)) AS k) GROUP BY ALL")
def sm_sliding(spark, sf_dir):
    return load(spark, sf_dir, "events", ["ts", "event_type"]).groupBy(F.window("ts", "2 hours", "30 minutes").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start_"), "event_type", "n")


@P.query("sm_session", "WITH g AS (SELECT user_id, ts, (ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE)::INTEGER AS new_ FROM events), s AS (SELECT user_id, ts, sum(coalesce(new_, 1)) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, min(ts) AS start_, count(*) AS n FROM s GROUP BY user_id, k")
def sm_session(spark, sf_dir):
    return load(spark, sf_dir, "events", ["ts", "user_id"]).groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start_"), "n")


def _round_trip(kind: str, table: str, **options):
    def run(spark, sf_dir):
        df = load(spark, sf_dir, table)
        path = f"{shared_folder(spark)}/corpusloom/{kind}-{uuid.uuid4().hex}"
        df.write.format(kind).options(**options).save(path)
        return spark.read.format(kind).schema(df.schema).options(**options).load(path)

    return run


for _kind, _table_name, _options_ in (("json", "conversations", {"compression": "gzip"}), ("csv", "customer", {"header": True}), ("orc", "part", {})):
    P.query(f"io_{_kind}_roundtrip", f"SELECT * FROM {_table_name}")(_round_trip(_kind, _table_name, **_options_))


@P.query("io_text_roundtrip", "SELECT item_id, text FROM benchmark")
def io_text_roundtrip(spark, sf_dir):
    """Compressed text shards of one JSON object a line, read by line; files of bounded rows, as such shards are not split."""
    path = f"{shared_folder(spark)}/corpusloom/text-{uuid.uuid4().hex}"
    items = load(spark, sf_dir, "benchmark", ["item_id", "text"])
    items.select(F.to_json(F.struct("item_id", "text")).alias("value")).write.option("compression", "gzip").option("maxRecordsPerFile", 1_000_000).text(path)
    return spark.read.text(path).select(F.from_json("value", items.schema).alias("x")).select("x.*")


@P.query("io_partition_prune", "SELECT doc_id, lang FROM documents WHERE lang = 'fr'")
def io_partition_prune(spark, sf_dir):
    """Written by language with files of bounded rows; the filter reads one folder."""
    path = f"{shared_folder(spark)}/corpusloom/by-lang-{uuid.uuid4().hex}"
    load(spark, sf_dir, "documents", ["doc_id", "lang", "text"]).write.option("maxRecordsPerFile", 1_000_000).partitionBy("lang").parquet(path)
    return spark.read.parquet(path).filter("lang = 'fr'").select("doc_id", "lang")


QUERIES, ORACLES = P.queries, P.oracles
