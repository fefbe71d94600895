"""The relational operators that the methods stand on, each over a given table.

Both engines read the same text unless a dialect differs; then the twin is
beside it.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from corpusloom.plans.registering import Plans
from corpusloom.sources.tables import load

P = Plans()
q = P.shared_sql

# ---- projections, filters, scalar functions
q("sc_project", "SELECT o_orderkey, o_totalprice * 2 AS doubled, CAST(floor(o_totalprice) AS BIGINT) AS whole, CASE WHEN o_orderstatus = 'F' THEN 'done' WHEN o_orderstatus = 'O' THEN 'open' ELSE 'part' END AS state FROM {orders}")
q("sc_nulls", "SELECT d.doc_id, coalesce(l.quality, -1) AS quality, nullif(l.toxic, 0) AS toxic, l.quality IS NULL AS unlabelled, (l.quality IS NOT DISTINCT FROM l.toxic) AS same FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id")
q("sc_predicates", "SELECT l_orderkey, l_linenumber FROM {lineitem} WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND (l_linestatus LIKE 'F%' OR l_discount > 0.05) AND EXISTS (SELECT 1 FROM {orders} WHERE o_orderkey = l_orderkey AND o_orderstatus <> 'O')")
q("sc_strings", r"SELECT item_id, lower(text) AS low, trim(text) AS cut, length(text) AS n, substring(text, 3, 5) AS part, reverse(substring(text, 1, 10)) AS back, translate(text, 'aeiou', 'AEIOU') AS vowels, regexp_replace(text, '[0-9]', '#') AS masked, concat_ws('-', substring(text, 1, 2), 'x') AS joined, lpad(CAST(item_id AS STRING), 6, '0') AS padded, instr(text, 'e') AS at, levenshtein(CAST(item_id AS STRING), '137') AS dist FROM {benchmark}", r"SELECT item_id, lower(text) AS low, trim(text) AS cut, length(text) AS n, substring(text, 3, 5) AS part, reverse(substring(text, 1, 10)) AS back, translate(text, 'aeiou', 'AEIOU') AS vowels, regexp_replace(text, '[0-9]', '#', 'g') AS masked, concat_ws('-', substring(text, 1, 2), 'x') AS joined, lpad(CAST(item_id AS VARCHAR), 6, '0') AS padded, instr(text, 'e') AS at, levenshtein(CAST(item_id AS VARCHAR), '137') AS dist FROM {benchmark}")
q("sc_math", "SELECT p_partkey, round(pow(p_size, 1.5), 6) AS power, round(ln(p_retailprice), 6) AS log_, round(exp(p_size / 50.0D), 6) AS e, round(cos(p_size), 6) AS c, floor(p_retailprice / 7) AS f, greatest(p_size, 20) AS hi, least(p_size, 20) AS lo, p_size & 7 AS bits, p_size % 5 AS rest FROM {part}", "SELECT p_partkey, round(pow(p_size, 1.5), 6) AS power, round(ln(p_retailprice), 6) AS log_, round(exp(p_size / 50.0), 6) AS e, round(cos(p_size), 6) AS c, floor(p_retailprice / 7)::BIGINT AS f, greatest(p_size, 20) AS hi, least(p_size, 20) AS lo, p_size & 7 AS bits, p_size % 5 AS rest FROM {part}")
q("sc_dates", "SELECT o_orderkey, date_trunc('MONTH', o_orderdate) AS month_, extract(YEAR FROM o_orderdate) AS y, extract(DAY FROM o_orderdate) AS d, datediff(o_orderdate, TIMESTAMP_NTZ'1992-01-01') AS days, o_orderdate + INTERVAL '7' DAY AS week_on FROM {orders}", "SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS month_, extract(year FROM o_orderdate)::INTEGER AS y, extract(day FROM o_orderdate)::INTEGER AS d, date_diff('day', TIMESTAMP '1992-01-01', o_orderdate)::INTEGER AS days, o_orderdate + INTERVAL 7 DAY AS week_on FROM {orders}")
q("sc_json", "SELECT event_id, CAST(get_json_object(props, '$.k') AS INT) AS k FROM {events}", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM {events}")
q("sc_variant", "SELECT event_id, variant_get(parse_json(props), '$.k', 'int') AS k FROM {events}", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM {events}")
q("sc_arrays", "SELECT vec_id, round(aggregate(transform(embedding, x -> CAST(x AS DOUBLE) * x), 0D, (a, x) -> a + x), 4) AS norm2, size(filter(embedding, x -> x > 0)) AS positive, exists(embedding, x -> x > 0.9) AS any_high, round(array_max(embedding), 5) AS top FROM {embeddings}", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x)), 4) AS norm2, len(list_filter(embedding, lambda x: x > 0)) AS positive, len(list_filter(embedding, lambda x: x > 0.9)) > 0 AS any_high, round(list_max(embedding), 5) AS top FROM {embeddings}")
q("sc_maps", "SELECT event_type, k, v FROM (SELECT event_type, map_from_arrays(array('n', 'users'), array(count(*), count(DISTINCT user_id))) AS m FROM {events} GROUP BY event_type) LATERAL VIEW explode(m) t AS k, v", "SELECT event_type, 'n' AS k, count(*) AS v FROM {events} GROUP BY 1 UNION ALL SELECT event_type, 'users', count(DISTINCT user_id) FROM {events} GROUP BY 1")
q("sc_u01", "SELECT doc_id, (CAST(conv(substr(md5(concat(doc_id, ':42')), 1, 13), 16, 10) AS BIGINT) + 0.5D) / 4503599627370496D AS u FROM {documents}", "SELECT doc_id, (('0x' || substr(md5(doc_id || ':42'), 1, 13))::BIGINT + 0.5::DOUBLE) / 4503599627370496.0::DOUBLE AS u FROM {documents}")

# ---- joins
q("jn_broadcast", "SELECT /*+ BROADCAST(n) */ c.c_custkey, n.n_name FROM {customer} c JOIN {nation} n ON c.c_nationkey = n.n_nationkey")
q("jn_sort_merge", "SELECT /*+ MERGE(l) */ o.o_orderkey, count(*) AS n, round(sum(l.l_quantity), 2) AS qty FROM {orders} o JOIN {lineitem} l ON o.o_orderkey = l.l_orderkey GROUP BY o.o_orderkey")
q("jn_shuffle_hash", "SELECT /*+ SHUFFLE_HASH(c) */ c.c_mktsegment, count(*) AS n FROM {orders} o JOIN {customer} c ON o.o_custkey = c.c_custkey GROUP BY c.c_mktsegment")
q("jn_outer", "SELECT coalesce(s.s_nationkey, c.c_nationkey) AS nation, s.n AS suppliers, c.n AS customers FROM (SELECT s_nationkey, count(*) AS n FROM {supplier} GROUP BY s_nationkey) s FULL JOIN (SELECT c_nationkey, count(*) AS n FROM {customer} WHERE c_acctbal > 5000 GROUP BY c_nationkey) c ON s.s_nationkey = c.c_nationkey")
q("jn_semi", "SELECT d.doc_id FROM {documents} d LEFT SEMI JOIN {labels} l ON d.doc_id = l.doc_id", "SELECT doc_id FROM {documents} WHERE doc_id IN (SELECT doc_id FROM {labels})")
q("jn_anti", "SELECT d.doc_id FROM {documents} d LEFT ANTI JOIN {labels} l ON d.doc_id = l.doc_id", "SELECT doc_id FROM {documents} WHERE doc_id NOT IN (SELECT doc_id FROM {labels})")
q("jn_cross", "SELECT r.r_name, s.alpha FROM {region} r CROSS JOIN (VALUES (3), (6), (9)) s(alpha)")
q("jn_range", "SELECT p.p_partkey, b.band FROM {part} p JOIN (VALUES (0, 950.0, 'low'), (1, 1000.0, 'mid'), (2, 5000.0, 'high')) b(i, top, band) ON p.p_retailprice < b.top AND p.p_retailprice >= CASE b.i WHEN 0 THEN 0 WHEN 1 THEN 950 ELSE 1000 END")
q("jn_interval", "SELECT s.event_id AS signup, count(*) AS n FROM {events} s JOIN {events} e ON e.user_id = s.user_id AND e.ts > s.ts AND e.ts <= s.ts + INTERVAL '1' HOUR WHERE s.event_type = 'signup' GROUP BY s.event_id")
q("jn_self", "SELECT x.s_suppkey AS a, y.s_suppkey AS b FROM {supplier} x JOIN {supplier} y ON x.s_nationkey = y.s_nationkey AND x.s_suppkey < y.s_suppkey")
q("jn_correlated", "SELECT c_custkey FROM {customer} c WHERE c_acctbal > (SELECT avg(c2.c_acctbal) FROM {customer} c2 WHERE c2.c_nationkey = c.c_nationkey)")
q("jn_lateral", "SELECT n.n_name, t.c_custkey FROM {nation} n, LATERAL (SELECT c_custkey FROM {customer} c WHERE c.c_nationkey = n.n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2) t")


@P.query("jn_asof", "WITH c AS (SELECT user_id, ts, event_id FROM events WHERE event_type = 'click'), p AS (SELECT user_id, ts, event_id FROM events WHERE event_type = 'purchase') SELECT p.event_id AS purchase, (SELECT max(c.ts) FROM c WHERE c.user_id = p.user_id AND c.ts <= p.ts) AS click_ts FROM p")
def jn_asof(spark, sf_dir):
    """Last click before each purchase, by one union and one window; no pair of the two sides is formed."""
    from corpusloom.operators.asof import last_before

    e = load(spark, sf_dir, "events", ["event_id", "ts", "user_id", "event_type"])
    found = last_before(e.filter("event_type = 'purchase'"), e.filter("event_type = 'click'").withColumn("click_ts", F.col("ts")), "user_id", "ts", ["click_ts"])
    return found.select(F.col("event_id").alias("purchase"), "click_ts")


@P.query("jn_salted", "SELECT event_type, count(*) AS n, round(sum(value * w), 4) AS weighted FROM events JOIN (VALUES ('view', 1.0), ('click', 2.0), ('purchase', 5.0)) t(kind, w) ON event_type = kind GROUP BY event_type")
def jn_salted(spark, sf_dir):
    from corpusloom.operators.asof import salted_join

    e = load(spark, sf_dir, "events", ["event_type", "value"])
    w = spark.createDataFrame([("view", 1.0), ("click", 2.0), ("purchase", 5.0)], "event_type string, w double")
    return salted_join(e, w, "event_type", 8).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(F.col("value") * F.col("w")), 4).alias("weighted"))


# ---- aggregates, windows, sorts, sets
q("ag_pricing", "SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS sum_qty, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue, round(avg(l_discount), 6) AS avg_disc, min(l_quantity) AS lo, max(l_quantity) AS hi, count(*) AS n FROM {lineitem} WHERE l_shipdate <= DATE '1998-09-02' GROUP BY l_returnflag, l_linestatus")
q("ag_collect", "SELECT n_regionkey, array_join(array_sort(collect_set(n_name)), ',') AS names, count(*) AS n FROM {nation} GROUP BY n_regionkey", "SELECT n_regionkey, array_to_string(list_sort(list(DISTINCT n_name)), ',') AS names, count(*) AS n FROM {nation} GROUP BY n_regionkey")
q("ag_distinct", "SELECT event_type, count(DISTINCT user_id) AS users, count(*) FILTER (WHERE value > 50) AS high FROM {events} GROUP BY event_type")
q("ag_conditional", "SELECT user_id, count_if(event_type = 'click') AS clicks, bool_and(value > 0) AS all_pos, bool_or(value > 90) AS any_high, max_by(event_id, struct(value, event_id)) AS best FROM {events} GROUP BY user_id", "SELECT user_id, count_if(event_type = 'click')::BIGINT AS clicks, bool_and(value > 0) AS all_pos, bool_or(value > 90) AS any_high, arg_max(event_id, row(value, event_id)) AS best FROM {events} GROUP BY user_id")
for name, clause in (("rollup", "ROLLUP (o_orderstatus, o_orderpriority)"), ("cube", "CUBE (o_orderstatus, o_orderpriority)"), ("grouping_sets", "GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")):
    q(f"ag_{name}", f"SELECT o_orderstatus, o_orderpriority, CAST(grouping(o_orderstatus) AS INT) AS g1, CAST(grouping(o_orderpriority) AS INT) AS g2, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM {{orders}} GROUP BY {clause}")
q("ag_pivot", "SELECT * FROM (SELECT l_returnflag, l_linestatus, l_quantity FROM {lineitem}) PIVOT (sum(l_quantity) FOR l_linestatus IN ('F' AS f, 'O' AS o))", "SELECT l_returnflag, sum(l_quantity) FILTER (l_linestatus = 'F') AS f, sum(l_quantity) FILTER (l_linestatus = 'O') AS o FROM {lineitem} GROUP BY 1")
q("ag_unpivot", "SELECT p_partkey, kind, v FROM (SELECT p_partkey, CAST(p_size AS DOUBLE) AS size_, p_retailprice AS price FROM {part}) UNPIVOT (v FOR kind IN (size_, price))")
q("ag_stats", "SELECT event_type, round(var_samp(value), 6) AS v, round(stddev(value), 6) AS s, round(corr(value, user_id), 6) AS c, round(covar_samp(value, user_id), 6) AS cv, round(regr_slope(value, user_id), 6) AS slope, round(regr_intercept(value, user_id), 6) AS icept FROM {events} GROUP BY event_type", "SELECT event_type, round(var_samp(value), 6) AS v, round(stddev(value), 6) AS s, round(corr(value, user_id), 6) AS c, round(covar_samp(value, user_id), 6) AS cv, round(regr_slope(value, user_id), 6) AS slope, round(regr_intercept(value, user_id), 6) AS icept FROM {events} GROUP BY event_type")
q("ag_percentile", "SELECT event_type, round(percentile(value, 0.05), 6) AS p05, round(median(value), 6) AS p50 FROM {events} GROUP BY event_type", "SELECT event_type, round(quantile_cont(value, 0.05), 6) AS p05, round(median(value), 6) AS p50 FROM {events} GROUP BY event_type")
q("ag_having", "SELECT o_custkey, count(*) AS n, round(sum(o_totalprice) / count(*), 4) AS mean FROM {orders} GROUP BY o_custkey HAVING count(*) > 10 AND avg(o_totalprice) > 1000")
q("wn_ranking", "SELECT c_custkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM {customer} WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey)")
q("wn_analytic", "SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after, first_value(value) OVER w AS first_, nth_value(value, 2) OVER w AS second_ FROM {events} WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
q("wn_running", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 4) AS running FROM {events}")
q("wn_sliding", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 4) AS smooth FROM {events}")
q("wn_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL '1' DAY PRECEDING AND CURRENT ROW) AS last_day FROM {events}")
q("wn_islands", "SELECT user_id, min(k) AS from_, max(k) AS to_ FROM (SELECT user_id, k, k - row_number() OVER (PARTITION BY user_id ORDER BY k) AS g FROM (SELECT DISTINCT user_id, extract(DAY FROM ts) AS k FROM {events})) GROUP BY user_id, g")
q("wn_sessions", "SELECT user_id, sid, count(*) AS n FROM (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS sid FROM (SELECT user_id, ts, event_id, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) >= ts - INTERVAL '6' HOUR THEN 0 ELSE 1 END AS fresh FROM {events})) GROUP BY user_id, sid")
q("so_sort", "SELECT s_suppkey, s_acctbal FROM {supplier} ORDER BY s_acctbal DESC NULLS LAST, s_suppkey")
q("so_topk", "SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 5")
q("so_topk_group", "SELECT c_nationkey, c_custkey FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS rn FROM {customer}) WHERE rn <= 3")
q("st_union", "SELECT c_nationkey AS k FROM {customer} UNION SELECT s_nationkey FROM {supplier}")
q("st_intersect", "SELECT c_nationkey AS k FROM {customer} INTERSECT SELECT s_nationkey FROM {supplier}")
q("st_except", "SELECT doc_id FROM {documents} EXCEPT SELECT doc_id FROM {labels}")
q("st_except_all", "SELECT c_nationkey AS k FROM {customer} EXCEPT ALL SELECT s_nationkey FROM {supplier}")
q("st_cte", "WITH RECURSIVE t(n) AS (SELECT 1 UNION ALL SELECT n + 1 FROM t WHERE n < 10), r AS (SELECT n_regionkey, count(*) AS c FROM {nation} GROUP BY n_regionkey) SELECT t.n, r.c FROM t JOIN r ON t.n = r.n_regionkey + 1")
q("st_sample_keyed", "SELECT doc_id FROM {documents} WHERE CAST(conv(substr(md5(concat(doc_id, ':9')), 1, 13), 16, 10) AS BIGINT) % 100 < 10", "SELECT doc_id FROM {documents} WHERE ('0x' || substr(md5(doc_id || ':9'), 1, 13))::BIGINT % 100 < 10")
q("st_sample_stratified", "SELECT source, doc_id FROM (SELECT source, doc_id, row_number() OVER (PARTITION BY source ORDER BY md5(concat(doc_id, ':3'))) AS rn FROM {documents}) WHERE rn <= 5", "SELECT source, doc_id FROM (SELECT source, doc_id, row_number() OVER (PARTITION BY source ORDER BY md5(doc_id || ':3')) AS rn FROM {documents}) WHERE rn <= 5")
q("io_scan_parquet", "SELECT l_orderkey, l_quantity FROM {lineitem} WHERE l_shipdate >= DATE '1997-01-01'")
q("io_page_text", r"SELECT page_id, trim(regexp_replace(regexp_replace(regexp_replace(html, '(?is)<(script|style|head)[^>]*>.*?</(script|style|head)>', ' '), '<[^>]*>', ' '), '[ \\t\\n]+', ' ')) AS text FROM {pages}", r"SELECT page_id, trim(regexp_replace(regexp_replace(regexp_replace(html, '<(script|style|head)[^>]*>.*?</(script|style|head)>', ' ', 'gis'), '<[^>]*>', ' ', 'g'), '[ \t\n]+', ' ', 'g')) AS text FROM {pages}")
q("io_url_host", "SELECT page_id, parse_url(url, 'HOST') AS host, parse_url(url, 'PATH') AS path FROM {pages}", r"SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) AS path FROM {pages}")
q("sm_tumbling", "SELECT window(ts, '1 day').start AS day, event_type, count(*) AS n FROM {events} GROUP BY window(ts, '1 day'), event_type", "SELECT date_trunc('day', ts)::TIMESTAMP AS day, event_type, count(*) AS n FROM {events} GROUP BY ALL")
q("hs_unique", "SELECT user_id, event_type FROM (SELECT user_id, event_type, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS rn FROM {events}) WHERE rn = 1")
q("hs_stages", "SELECT event_type, CAST(floor(value / 30) AS INT) AS stage, count(*) AS n FROM {events} GROUP BY event_type, CAST(floor(value / 30) AS INT)")
q("hs_duration_fit", "SELECT round(regr_slope(value, ln(k)), 6) AS slope, round(regr_intercept(value, ln(k)), 6) AS icept FROM (SELECT value, CAST(get_json_object(props, '$.k') AS DOUBLE) + 1 AS k FROM {events})", "SELECT round(regr_slope(value, ln(k)), 6) AS slope, round(regr_intercept(value, ln(k)), 6) AS icept FROM (SELECT value, CAST(json_extract_string(props, '$.k') AS DOUBLE) + 1 AS k FROM {events})")


@P.query("ag_approx_distinct")
def ag_approx_distinct(spark, sf_dir):
    """HyperLogLog and exact counts side by side; a test holds the error bound."""
    return load(spark, sf_dir, "events", ["event_type", "user_id", "event_id"]).groupBy("event_type").agg(F.approx_count_distinct("event_id", 0.02).alias("approx"), F.count_distinct("event_id").alias("exact"), F.percentile_approx("user_id", 0.5, 10000).alias("p50"))


@P.query("so_knn", "SELECT a.vec_id AS q, b.vec_id AS nearest FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id WHERE a.vec_id % 20 = 0 QUALIFY row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_cosine_similarity(a.embedding, b.embedding), 5) DESC, b.vec_id) <= 5")
def so_knn(spark, sf_dir):
    """Five nearest by cosine for a stated query set; the queries are the side that is broadcast."""
    from corpusloom.operators.vectors import nearest

    v = load(spark, sf_dir, "embeddings", ["vec_id", "embedding"])
    return nearest(v.filter("vec_id % 20 = 0"), v, 5)


@P.query("so_knn_lsh")
def so_knn_lsh(spark, sf_dir):
    """The same by random projections; a test holds its recall against so_knn."""
    from corpusloom.operators.vectors import nearest_lsh

    v = load(spark, sf_dir, "embeddings", ["vec_id", "embedding"])
    return nearest_lsh(v.filter("vec_id % 20 = 0"), v, 5)


@P.query("sm_interval_join", "SELECT v.event_id AS view_id, p.event_id AS purchase_id FROM events v JOIN events p ON p.user_id = v.user_id AND p.ts > v.ts AND p.ts <= v.ts + INTERVAL 1 HOUR WHERE v.event_type = 'view' AND p.event_type = 'purchase'")
def sm_interval_join(spark, sf_dir):
    from corpusloom.streaming.shards import purchases_after_views

    return purchases_after_views(load(spark, sf_dir, "events"))


QUERIES, ORACLES = P.queries, P.oracles
