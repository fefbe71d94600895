"""Boundaries of the rules, worked examples and invariants."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from corpusloom.functions.words import plain_words
from corpusloom.operators import asof, contamination, dedup, mixture, overlap, quality, ranking, study
from corpusloom.plans import suite

GRAM = " ".join(f"w{i}" for i in range(13))


def docs(spark, *texts):
    return spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")


def bench(spark, text=GRAM):
    return spark.createDataFrame([(0, text)], "item_id long, text string")


def test_words_lose_case_and_marks(spark):
    got = docs(spark, "Hello, WORLD!  foo-bar").select(plain_words(F.col("text")).alias("w")).first()["w"]
    assert got == ["hello", "world", "foobar"]


@pytest.mark.parametrize(("side", "kept"), [(399, []), (400, [200, 200])])
def test_pieces_of_200_characters_stay(spark, side, kept):
    text = "a" * (side - 1) + " " + GRAM + " " + "b" * (side - 1)
    out = contamination.decontaminate(docs(spark, text), bench(spark)).collect()
    assert [len(r["text"]) for r in out] == kept


def test_a_document_cut_in_the_middle(spark):
    text = "a" * 499 + " " + GRAM.upper() + " " + "b" * 499
    out = contamination.decontaminate(docs(spark, text), bench(spark)).collect()
    assert [len(r["text"]) for r in out] == [300, 300]


@pytest.mark.parametrize(("hits", "left"), [(9, 10), (10, 0)])
def test_more_than_ten_pieces_remove_the_document(spark, hits, left):
    filler = " " + "x" * 700 + " "
    text = filler + filler.join([GRAM] * hits) + filler
    out = contamination.decontaminate(docs(spark, text), bench(spark)).collect()
    assert len(out) == left


@pytest.mark.parametrize(("copies", "cut"), [(10, True), (11, False)])
def test_a_gram_in_more_than_ten_documents_is_ignored(spark, copies, cut):
    text = "a" * 499 + " " + GRAM + " " + "b" * 499
    out = contamination.decontaminate(docs(spark, *[text + str(i) for i in range(copies)]), bench(spark))
    assert (out.filter("piece_no > 0").count() > 0) == cut


def test_skipping_long_documents_leaves_them_whole(spark):
    text = "a" * 499 + " " + GRAM + " " + "b" * 499
    out = contamination.decontaminate(docs(spark, text), bench(spark), contamination.Config(skip_longer_than=100)).collect()
    assert [r["text"] for r in out] == [text]


def test_keep_probability_matches_the_draw(spark):
    s = np.array([1, 0.75, 0.5, 0.25, 0])
    got = [r[0] for r in spark.createDataFrame([(float(x),) for x in s], "score double").select(quality.keep_probability(F.col("score"))).collect()]
    assert np.allclose(got, [1, 0.13422, 0.02601, 0.00650, 0.001953], atol=1e-5)
    draws = np.random.default_rng(0).pareto(9, 400_000)
    assert np.allclose(got, [(draws > 1 - x).mean() for x in s], atol=2e-3)


def test_minhash_agreement_follows_jaccard(spark):
    a, b = (" ".join(f"t{i}" for i in r) for r in (range(0, 90), range(10, 100)))
    rows = docs(spark, a, b)
    sig = [r["sig"] for r in dedup.token_sets(rows).select("doc_id", dedup.minhash(F.col("toks"), 200).alias("sig")).orderBy("doc_id").collect()]
    assert abs(np.mean(np.array(sig[0]) == np.array(sig[1])) - 0.8) < 0.1


def test_components_of_a_long_chain(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(20)] + [(30, 31)], "a long, b long")
    got = {r["doc_id"]: r["cluster"] for r in dedup.connected_components(edges).collect()}
    assert got == {**{i: 0 for i in range(21)}, 30: 30, 31: 30}


def test_packing_conserves_tokens(spark):
    lengths = spark.createDataFrame([(i, n) for i, n in enumerate([3, 5, 2, 0, 40])], "doc_id long, n long")
    got = mixture.pack_sequences(lengths, 4).collect()
    assert sum(r["doc_to"] - r["doc_from"] for r in got) == 50
    assert all(0 < r["doc_to"] - r["doc_from"] <= 4 for r in got)
    per = {}
    for r in got:
        per[r["seq_id"]] = per.get(r["seq_id"], 0) + r["doc_to"] - r["doc_from"]
    assert max(per.values()) <= 4 and max(per) == (50 + 5 - 1) // 4 or max(per) == (50 + 5 - 2) // 4


@pytest.mark.parametrize(("length", "n"), [(5, 8), (10, 10), (40, 13)])
def test_n_is_clamped(spark, length, n):
    items = spark.createDataFrame([("b", length)] * 3, "bench string, n_words long")
    assert overlap.choose_n(items).first()["n"] == n


def test_relative_differences_of_the_published_row(spark):
    row = spark.range(1).select(*[overlap.relative_difference(F.lit(29.5), F.lit(36.5), f) for f in ("plain", "symmetric")]).first()
    assert [round(100 * x, 1) for x in row] == [-19.2, -21.2]


def test_learning_rate_and_nucleus(spark):
    got = [r[0] for r in spark.createDataFrame([(0.0,), (187.5e6,), (260e9,), (400e9,)], "t double").select(mixture.lr_multiplier(F.col("t"))).collect()]
    assert np.allclose(got, [0, 0.5, 0.1, 0.1])
    dist = spark.createDataFrame([("x", t, n) for t, n in (("a", 50), ("b", 30), ("c", 15), ("d", 5))], "lang string, token string, n long")
    kept = {r["token"]: r["prob"] for r in study.nucleus(dist).collect()}
    assert np.allclose([kept["a"], kept["b"], kept["c"]], [0.526, 0.316, 0.158], atol=1e-3) and "d" not in kept


def test_ranks_and_best_rows_equal_a_plain_sort(spark):
    rows = [(i, i % 3, (i * 37 % 11) / 11) for i in range(200)]
    df = spark.createDataFrame(rows, "doc_id long, g int, score double").repartition(7)
    got = {r["doc_id"]: r["rank"] for r in ranking.ranked(df, ["g"], [F.desc("score"), F.col("doc_id")]).collect()}
    for g in range(3):
        own = sorted((r for r in rows if r[1] == g), key=lambda r: (-r[2], r[0]))
        assert [got[r[0]] for r in own] == list(range(1, len(own) + 1))
    wanted = sorted(rows, key=lambda r: (-r[2], r[0]))
    for n in (0, 1, 25, 200):
        assert {r["doc_id"] for r in ranking.best(df, n).collect()} == {r[0] for r in wanted[:n]}


def test_nucleus_ends_within_tied_tokens(spark):
    dist = spark.createDataFrame([("x", t, 1) for t in "jihgfedcba"], "lang string, token string, n long")
    assert {r["token"] for r in study.nucleus(dist, 0.35).collect()} == set("abcd")


def test_size_classes_lose_no_pair(spark):
    texts = [" ".join(f"w{k}" for k in range(n)) for n in (1, 2, 3, 4, 5, 8, 10, 16, 20, 25, 31, 32, 40, 50)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    sizes = [len(t.split()) for t in texts]
    wanted = {(r["a"], r["b"]) for r in dedup.candidates(dedup.signatures(df)).collect() if 10 * min(sizes[r["a"]], sizes[r["b"]]) >= 8 * max(sizes[r["a"]], sizes[r["b"]])}
    signed = dedup.token_sets(df).withColumn("sig", dedup.minhash(F.col("toks")))
    assert {(r["a"], r["b"]) for r in dedup.alike(signed).collect()} == wanted and (8, 9) in wanted


@pytest.mark.parametrize(("df", "quantile"), [(5, 2.5706), (10, 2.2281), (30, 2.0423), (1000, 1.9623)])
def test_t_quantile(spark, df, quantile):
    assert abs(spark.sql(f"SELECT {study.t_quantile_sql(str(df))} AS q").first()["q"] - quantile) < 2e-3


def test_feed_forward_width():
    assert mixture.ffn_width(768) == 3072


def test_t_tail():
    assert abs(study.t_tail(2.0, 10) - 0.07339) < 1e-4
    assert abs(study.t_tail(0.0, 5) - 1) < 1e-9


def test_as_of_takes_the_last_row_before(spark):
    left = spark.createDataFrame([(1, 5), (1, 1), (2, 9)], "k int, ts int")
    right = spark.createDataFrame([(1, 2, "a"), (1, 5, "b"), (1, 7, "c")], "k int, ts int, v string")
    got = {(r["k"], r["ts"]): r["v"] for r in asof.last_before(left, right, "k", "ts", ["v"]).collect()}
    assert got == {(1, 5): "b", (1, 1): None, (2, 9): None}


def test_the_probe_does_not_shuffle_the_corpus(spark):
    plan = contamination.collisions(docs(spark, GRAM), bench(spark))._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan


def test_the_bloom_filter_grows_with_the_grams(spark, tmp_path):
    """A million training grams and 200 unseen ones; the filter of fixed size lets 42 of them pass."""
    long = F.expr("array_join(transform(sequence(1, 10007), k -> concat('d', id, 'w', k)), ' ')")
    spark.range(100).select(F.col("id").alias("doc_id"), long.alias("text"), F.lit("en").alias("lang"), F.lit("s").alias("source"), F.lit(1).cast("long").alias("n_chars")).write.parquet(f"{tmp_path}/documents.parquet")
    seen, unseen = " ".join(f"d3w{k}" for k in range(50, 58)), [" ".join(f"i{i}u{k}" for k in range(8)) for i in range(200)]
    spark.createDataFrame([(i, t) for i, t in enumerate([seen, *unseen])], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    rows = suite.bl_bloom_sized(spark, str(tmp_path)).collect()
    assert [(r["item_id"], r["n_grams"], r["bloom_grams"]) for r in rows if r["exact_dirty"]] == [(0, 1, 1)]
    assert len(rows) == 201 and sum(r["bloom_dirty"] for r in rows) <= 3


def test_near_vectors_by_projections(spark):
    from corpusloom import registry

    q = registry.queries()
    exact, found = ({tuple(r) for r in q[n](spark, "/root/testdata/sf0.01").collect()} for n in ("so_knn", "so_knn_lsh"))
    assert len(exact & found) >= 0.9 * len(exact)


def test_vectors_that_are_null_empty_or_of_other_lengths_have_their_own_buckets(spark):
    from corpusloom.operators.vectors import sign_buckets

    rows = spark.createDataFrame([(0, None), (1, []), (2, [1.0, 2.0]), (3, [1.0, 2.0]), (4, [1.0, -2.0, 0.5])], "vec_id int, embedding array<float>")
    got = {r["vec_id"]: r["b"] for r in rows.coalesce(1).select("vec_id", sign_buckets(F.col("embedding"), 3, 4).alias("b")).collect()}
    assert got[0] is None and got[1] is None and got[2] == got[3] and len(got[4]) == 3


def test_p_values_of_known_tails(spark):
    rows = spark.createDataFrame([("a", 2.228139, 10.0), ("b", 0.0, 5.0), ("c", None, 5.0), ("d", -12.7062, 1.0)], "grp string, t double, df double")
    got = {r["grp"]: r["p"] for r in study.with_p(rows).collect()}
    assert got["a"] == pytest.approx(0.05, abs=1e-5) and got["b"] == 1.0 and got["c"] is None and got["d"] == pytest.approx(0.05, abs=1e-5)


def test_line_of_sizes_without_spread_has_no_fit(spark):
    flat = spark.createDataFrame([(2.0, 1.0), (2.0, 3.0), (0.0, 9.0), (None, 1.0)], "x double, y double")
    (row,) = study.log_line(flat, "x", "y").collect()
    assert (row["size_"], row["n"], row["fit"]) == (2.0, 2, None)


def test_set_join_finds_every_pair_of_brute_force(spark, monkeypatch):
    from corpusloom.operators import set_join

    rng = np.random.default_rng(3)
    texts = [" ".join(f"W{k}" for k in rng.integers(0, 60, n)) for n in rng.integers(1, 40, 40)]
    texts += [t.lower() + " w1" for t in texts] + [t + " x y z" for t in texts[:20]] + ["", None, "a", "A a"]
    sets = {i: frozenset((t or "").lower().split()) for i, t in enumerate(texts)}
    rep = {s: min(i for i in sets if sets[i] == s) for s in sets.values()}
    monkeypatch.setattr(set_join, "BLOCK_ROWS", 7)
    monkeypatch.setattr(set_join, "PLACES", 50)
    for percent in (50, 80):
        wanted = {(min(rep[x], rep[y]), max(rep[x], rep[y])) for x in rep for y in rep if x != y and x and y and 100 * len(x & y) >= percent * len(x | y)}
        wanted |= {(rep[s], i) for i, s in sets.items() if s and rep[s] != i}
        found = set_join.linked(docs(spark, *texts), percent, sketch=False)
        assert {(r["a"], r["b"]) for r in set_join.pairs_of_representatives(found).collect()} == wanted


def test_signatures_are_those_of_sql_and_are_taken_in_tasks(spark):
    texts = ["Ab  c\td a\u00a0b", "\u00c4 \u00e4 x\u000by\u001fz", "", None, "ab c"]
    df = docs(spark, *texts).selectExpr("doc_id", "text", "doc_id % 2 = 0 AS kept")
    found = dedup.signatures(df)
    assert found.columns == ["doc_id", "kept", "sig"] and "MapInArrow" in found._jdf.queryExecution().toString()
    wanted = dedup.token_sets(df).select("doc_id", "kept", dedup.minhash(F.col("toks")).alias("sig"))
    assert sorted(map(tuple, found.collect())) == sorted(map(tuple, wanted.collect()))


def _prefix_side(sets):
    import pandas as pd

    from corpusloom.operators import set_join

    prefix = [((s[: set_join.prefix_length(len(s), 80)] << np.uint64(4)) >> np.uint64(32)).astype("<u4").tobytes() for s in sets]
    return pd.DataFrame({"n": [len(s) for s in sets], "prefix": prefix, "odd": [set_join.parities(s) for s in sets]})


def test_prefixes_of_a_block_are_looked_up_once_whatever_is_counted_together(monkeypatch):
    from corpusloom.operators import set_join

    rng = np.random.default_rng(5)
    sets = [np.unique(rng.integers(0, 1 << 63, 60, dtype=np.uint64)) for _ in range(50)]
    side = _prefix_side([*sets, *[s[1:] for s in sets]])
    asked, plain = [], np.searchsorted
    monkeypatch.setattr(set_join, "PLACES", 30)
    monkeypatch.setattr(set_join.np, "searchsorted", lambda a, v, *side: asked.append(np.size(v)) or plain(a, v, *side))
    found = {(x, y) for xs, ys in set_join.common_prefixes(side, side, 80) for x, y in zip(xs.tolist(), ys.tolist(), strict=True) if x < y}
    assert found == {(i, i + 50) for i in range(50)}
    assert sum(asked) < 3 * sum(len(p) // 4 for p in side["prefix"])


def test_parities_keep_every_link_and_reject_most_other_pairs():
    from corpusloom.operators import set_join

    rng = np.random.default_rng(6)
    for n in (5, 60, 63, 64, 65, 300, 1000, 3000):
        own = np.unique(rng.integers(0, 1 << 63, n, dtype=np.uint64))
        less = own[: -(-8 * n // 10)]
        more = np.concatenate([own, rng.integers(0, 1 << 63, n // 4, dtype=np.uint64)])
        half = np.concatenate([own[: n // 2], rng.integers(0, 1 << 63, n // 2, dtype=np.uint64)])
        sides = [_prefix_side(s) for s in ([own] * 3, [less, more, half])]
        a, b = (s["n"].to_numpy() for s in sides)
        most = a + b - 2 * set_join.needed(a, b, 80)
        at = np.arange(3)
        near = set_join.Parities(sides[0]["odd"], sides[1]["odd"]).near(at, at, most)
        assert near[:2].all() and (n < 60 or n > 2048 or not near[2])


def test_a_large_group_of_copies_makes_a_row_a_copy(spark):
    pairs = dedup.near_pairs(docs(spark, *["one two three"] * 50, "one two three four", "else")).collect()
    assert len(pairs) == 49 and {r["a"] for r in pairs} == {0}


def test_no_query_on_near_pairs_writes_the_pairs_of_copies(spark, monkeypatch):
    from corpusloom.operators import set_join

    rows, plain = [], set_join.written
    monkeypatch.setattr(set_join, "written", lambda df, *name: (out := plain(df, *name), rows.append(out.count()))[0])
    texts = [*["one two three four five"] * 40, "one two three four five six", "else", None]
    df = docs(spark, *texts).withColumn("corpus", F.expr("if(doc_id < 40 AND doc_id % 2 = 0, 'links', 'crawl')"))
    ids = lambda found: {r["doc_id"] for r in found.collect()}
    pairs = lambda found: sorted((r["a"], r["b"]) for r in found.collect())
    near, within = dedup.near_pairs(df), dedup.near_pairs(df, scope=["corpus"])
    every = [(0, i) for i in range(1, 41)]
    assert pairs(near) == every == pairs(dedup.ml_pairs(df))
    assert pairs(within) == sorted([(i % 2, i) for i in range(2, 40)] + [(1, 40)])
    assert ids(dedup.drop_later(df, near)) == ids(dedup.keep_representative(df, dedup.connected_components(near))) == {0, 41, 42}
    assert ids(dedup.fuzzy_subtract(df.filter("corpus = 'crawl'"), df.filter("corpus = 'links'"))) == {41, 42}
    assert {(r["corpus"], r["n_before"], r["n_after"]) for r in dedup.shrinkage(df, dedup.drop_later(df, within)).collect()} == {("crawl", 23, 3), ("links", 20, 1)}
    assert dedup.minhash_quality(df).collect() == [(820, 0, 0)]
    assert max(rows) <= len(texts)


def test_candidate_buckets_do_not_grow_with_the_square(spark):
    rows = dedup.bucket_members(dedup.signatures(docs(spark, *["one two"] * 30))).collect()
    assert len(rows) == 300 and {r["n_links"] for r in rows} == {29}


def test_pieces_need_no_union_of_cut_and_whole_documents(spark):
    text = "a" * 499 + " " + GRAM + " " + "b" * 499
    plan = contamination.decontaminate(docs(spark, text, "whole", "", None), bench(spark))
    assert sorted((r["doc_id"], r["start"], r["end_"]) for r in plan.collect())[-1] == (1, 0, 5)
    assert "Union" not in plan._jdf.queryExecution().optimizedPlan().toString()


def test_lengths_have_no_distance_where_every_item_is_dirty(spark, tmp_path):
    from corpusloom import registry

    spark.createDataFrame([(1, GRAM, "en", "source_1", 1)], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(0, GRAM)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert [r["ks"] for r in registry.queries()["ov_subset_shift"](spark, str(tmp_path)).collect()] == [None]


def test_bleu_shuffles_no_gram(spark):
    plan = suite.am_bleu(spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    assert "gram" not in plan.replace("clipped_grams", "") and "Join" not in plan


def test_nearest_vectors_equal_sql_on_odd_ones_in_rounds(spark, monkeypatch):
    import duckdb

    from corpusloom import registry
    from corpusloom.operators import vectors

    rng = np.random.default_rng(3)
    rows = [(i, rng.standard_normal(8).astype("float32").tolist()) for i in range(400)]
    rows = [(i, v if i % 7 else rows[0][1]) for i, v in rows] + [(500, None), (520, [0.0] * 8), (521, [0.0] * 8)]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(3)
    monkeypatch.setattr(vectors, "SIDE", 16)
    con = duckdb.connect()
    con.execute("CREATE TABLE embeddings (vec_id BIGINT, embedding FLOAT[])")
    con.executemany("INSERT INTO embeddings VALUES (?, ?)", rows)
    for most in (10, 1000):
        got = vectors.nearest(table.filter("vec_id % 20 = 0"), table, 5, most).collect()
        assert sorted(map(tuple, got)) == sorted(con.execute(registry.oracle_sql()["so_knn"]).fetchall())


def test_nearest_vectors_shuffle_no_pair_but_the_best(spark):
    from corpusloom.operators import vectors

    rng = np.random.default_rng(4)
    rows = np.vstack([rng.standard_normal((300, 8)), np.tile(rng.standard_normal(8), (100, 1))]).astype("float32")
    own = vectors.Block(np.arange(400), rows, np.full(400, 8), (rows.astype("float64") ** 2).sum(axis=1), None)
    i, ids, _ = vectors.best(own[::20], own, 5)
    assert len(i) == 20 * 5
    assert [sorted(ids[i == q]) for q in range(15, 20)] == [[x for x in range(300, 306) if x != q * 20][:5] for q in range(15, 20)]


def test_projected_buckets_leave_what_one_sign_allows(spark):
    from corpusloom.operators import vectors

    rng = np.random.default_rng(5)
    rows = rng.standard_normal((200, 8)).astype("float32")
    table = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(rows)], "vec_id long, embedding array<float>")
    got = {tuple(r) for r in vectors.nearest_lsh(table.filter("vec_id % 20 = 0"), table, 3, tables=2, bits=6).collect()}
    keys = vectors._signs(rows, 2, 6)
    unit = rows / np.linalg.norm(rows, axis=1)[:, None]
    want = set()
    for q in range(0, 200, 20):
        near = [j for j in range(200) if j != q and any(bin(int(a ^ b)).count("1") <= 1 for a, b in zip(keys[q], keys[j], strict=True))]
        want |= {(q, j) for j in sorted(near, key=lambda j: (-round(float(unit[q] @ unit[j]), 5), j))[:3]}
    assert got == want


def test_copies_of_documents_are_not_shuffled(spark):
    from corpusloom import registry

    plan = registry.queries()["dc_replicated"](spark, "/root/testdata/sf0.001")
    assert not plan.collect()
    assert "SortMergeJoin" not in plan._jdf.queryExecution().executedPlan().toString()


def test_a_sweep_probes_the_texts_once_for_each_length(spark, monkeypatch):
    from corpusloom import registry

    lengths, probe = [], contamination.collisions
    monkeypatch.setattr(contamination, "collisions", lambda d, b, n=13: lengths.append(n) or probe(d, b, n))
    registry.queries()["dc_sweep"](spark, "/root/testdata/sf0.001")
    assert sorted(lengths) == [8, 13]


def sweep_texts():
    """Texts on which every setting of a sweep tells: two share a gram, one has eight words of one, one has a short end, one three hits."""
    h, k = (" ".join(f"{x}{i}" for i in range(13)) for x in "hk")
    a, b = "a" * 499 + " ", " " + "b" * 499
    return [a + GRAM + b, a + GRAM + b + "c", a + h + " " + "d" * 120, a + " ".join(k.split()[:8]) + b, a + (" " + "e" * 700 + " ").join([h.replace("h", "m")] * 3) + b, "plain", "", None], [GRAM, h, k, h.replace("h", "m")]


def test_a_sweep_varies_every_parameter_and_equals_sql(spark, tmp_path):
    import itertools

    import duckdb

    from corpusloom import registry
    from corpusloom.sources.tables import SCHEMAS

    texts, items = sweep_texts()
    spark.createDataFrame([(i, t, "en", "source_1", len(t or "")) for i, t in enumerate(texts)], SCHEMAS["documents"]).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(list(enumerate(items)), SCHEMAS["benchmark"]).write.parquet(f"{tmp_path}/benchmark.parquet")
    ours = registry.queries()["dc_sweep"](spark, str(tmp_path))
    settings = ["n", "window_", "max_docs", "min_chars", "max_pieces"]
    assert ours.columns == [*settings, "n_pieces", "n_chars"]
    con = duckdb.connect()
    for t in ("documents", "benchmark"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tmp_path}/{t}.parquet/*.parquet'")
    rows = [tuple(r) for r in ours.collect()]
    assert sorted(rows) == sorted(con.execute(registry.oracle_sql()["dc_sweep"]).fetchall())
    got = {r[:5]: r[5:] for r in rows}
    assert len(rows) == len(got)
    values = [sorted({g[i] for g in got}) for i in range(5)]
    assert all(len(v) > 1 for v in values) and set(got) == set(itertools.product(*values))
    for i in range(5):  # each parameter by itself changes what is left
        assert any(got[g] != got[(*g[:i], v, *g[i + 1 :])] for g in got for v in values[i])


def test_a_sweep_gives_what_each_setting_gives_alone(spark):
    texts, items = sweep_texts()
    d, b = docs(spark, *texts), spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    grid = [contamination.Config(n=8, side="total", max_docs=1), contamination.Config(count="after", max_pieces=1, min_chars=300)]
    got = {r["n"]: (r["n_pieces"], r["n_chars"]) for r in contamination.sweep(d, b, grid).collect()}
    for cfg in grid:
        alone = [len(r["text"]) for r in contamination.decontaminate(d, b, cfg).collect()]
        assert got[cfg.n] == (len(alone), sum(alone))
    none = contamination.sweep(d.filter("doc_id > 4"), b, grid[:1]).first()
    assert (none["n_pieces"], none["n_chars"]) == (1, 5)


@pytest.mark.parametrize("name, table, rows", [("cp_flops", "documents", 17), ("cp_pfdays", "documents", 34), ("ev_arithmetic", "customer", 8), ("ev_arith_composite", "part", 2)])
def test_rows_come_from_a_given_table(spark, tmp_path, name, table, rows):
    from corpusloom import registry
    from corpusloom.sources.tables import SCHEMAS

    made = {"documents": [(1, "a b", "en", "source_1", 3), (2, "c", "de", "source_1", 1)], "customer": [(7, "x", 1, 1.0, "y"), (9, "x", 1, 1.0, "y")], "part": [(7, "x", "y", "z", 1, 1.0), (9, "x", "y", "z", 1, 1.0)]}
    spark.createDataFrame(made[table], SCHEMAS[table]).write.parquet(f"{tmp_path}/{table}.parquet")
    got = registry.queries()[name](spark, str(tmp_path)).collect()
    assert len(got) == rows
    if name == "cp_flops":
        assert {r["tokens"] for r in got} == {3} and all(r["flops_match"] for r in got)
