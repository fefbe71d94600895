"""The ten operators against brute force, round trips, and awkward input."""

import hashlib
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from corpusloom.llm import fingerprints, html_layout, language_id, license_scan, mixing, packing, progressive_jpeg, quality_nbsvm, signature_join, url_filters

ROWS = [
    (1, "All rights reserved. Licensed under CC BY-NC 4.0.", "en", "a", 10),
    (1, "All rights reserved. Licensed under CC BY-NC 4.0.", "en", "a", 10),
    (2, None, None, None, None),
    (3, "", "fr", "b", 0),
    (None, "no id here\nbut two lines.", "en", None, 5),
    (4, "é" * 5000 + " word " * 3000, "fr", "b", 1),
    (5, "!!! 123", "de", "a", 7),
]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def awkward(spark):
    """Nulls in every column, empty and long texts, repeated rows, and columns named like the operators' own."""
    return spark.createDataFrame(ROWS, SCHEMA).withColumns({c: F.lit("mine") for c in ("rate", "score", "copy", "keys", "host", "diagonal")}).cache()


@pytest.fixture(scope="module")
def nothing(spark):
    return spark.createDataFrame([], SCHEMA)


# ---- 1


def test_mixing_follows_the_rates(spark):
    docs = spark.range(4000).select(F.col("id").alias("doc_id"), F.lit("x" * 10).alias("text"), F.when(F.col("id") < 3000, "big").otherwise("small").alias("source"))
    got = {r["source"]: r["n"] for r in mixing.mix(docs).groupBy("source").agg(F.count(F.lit(1)).alias("n")).collect()}
    assert abs(got["big"] - 2000) < 200 and abs(got["small"] - 2000) < 200


def test_mixing_does_not_depend_on_partitioning(spark):
    docs = spark.range(200).select(F.col("id").alias("doc_id"), F.lit("t").alias("text"), (F.col("id") % 3).cast("string").alias("source"))
    rows = lambda d: sorted((r["doc_id"], r["copy"]) for r in mixing.mix(d).collect())
    assert rows(docs.repartition(1)) == rows(docs.repartition(7))


def test_large_rates_are_sums_of_draws(spark):
    docs = spark.range(50).select(F.col("id").alias("doc_id"), F.lit("t").alias("text"), F.lit("s").alias("source"))
    n = mixing.mix(docs, budget=50 * 300.0).count()
    assert abs(n - 15000) < 800


def test_mixing_awkward(awkward, nothing):
    got = mixing.mix(awkward)
    assert {r["rate"] for r in got.select("rate").collect()} != {"mine"}
    assert mixing.mix(nothing).count() == 0


# ---- 2


@pytest.mark.parametrize("n", [1, 5, 6, 7, 4096])
def test_payload_round_trip(n):
    payload = np.random.default_rng(n).integers(0, 256, 64 * n, np.uint8).tobytes()
    image = progressive_jpeg.read_coefficients(progressive_jpeg.encode_payload(payload))
    assert progressive_jpeg.payload_of(image) == payload
    assert progressive_jpeg.rgb(image).shape == (image.height, image.width, 3)


def _bits(text):
    return progressive_jpeg._stuffed(np.frombuffer(text.encode(), np.uint8) - 48)


def test_general_scans_decode():
    """A grey file of three blocks with runs, end-of-band runs, negative values and newly found coefficients."""
    P = progressive_jpeg
    head = b"\xff\xd8" + P._segment(0xDB, b"\x00" + b"\x02" * 64) + P._segment(0xC2, bytes([8, 0, 8, 0, 24, 1, 1, 0x11, 0]))
    dc = P._huffman_segment(0, 0, {2: [0, 2, 3]})  # 00: size 0, 01: size 2, 10: size 3
    ac = P._huffman_segment(1, 0, {2: [0x01, 0x11], 3: [0x00, 0x10]})  # 00: 0/1, 01: 1/1, 100: EOB0, 101: EOB1
    scans = P._scan_header([(1, 0)], 0, 0, 0, 1) + _bits("01" + "11" + "00" + "10" + "011")  # +3, 0, -4 -> 3, 3, -1 (times 2)
    scans += P._scan_header([(1, 0)], 1, 5, 0, 1) + _bits("00" + "1" + "01" + "0" + "100" + "101" + "0")  # block 0: k1 = 1, k3 = -1; then two blocks end
    scans += P._scan_header([(1, 0)], 1, 5, 1, 0) + _bits("00" + "1" + "1" + "100" + "1" + "101" + "0")  # new +1 past a corrected +2, band ends, -2 corrected
    image = P.read_coefficients(head + dc + ac + scans + b"\xff\xd9")
    coef = image.components[0].coef
    assert coef[:, 0].tolist() == [6, 6, -2]
    assert coef[0, 1:6].tolist() == [3, 1, -3, 0, 0]
    assert not coef[1:, 1:].any()


def test_flat_image_is_flat():
    P = progressive_jpeg
    image = P.Image(16, 16, [P.Component(1, 1, 1, 0, 2, 2, 2, 2, np.zeros((4, 64), np.int32))], {0: np.ones(64, np.int32)}, b"")
    image.components[0].coef[:, 0] = 80
    assert (P.rgb(image) == 138).all()


def test_media_awkward(awkward, nothing):
    rows = progressive_jpeg.media_features(awkward).collect()
    assert len(rows) == len(ROWS) and progressive_jpeg.media_features(nothing).count() == 0
    by_id = {r["doc_id"]: r for r in rows}
    text = ROWS[0][1].encode()
    assert by_id[1]["payload_sha256"] == hashlib.sha256(text.ljust(64, b"\0")).hexdigest()
    assert by_id[2]["n_bytes"] == 0 and by_id[2]["payload_bytes"] == 64
    assert by_id[2]["feature"] == by_id[3]["feature"]
    decoded = progressive_jpeg.decode_media(progressive_jpeg.encode_texts(awkward)).collect()
    assert all(len(r["rgb"]) == 3 * r["width"] * r["height"] for r in decoded)


# ---- 3


def test_urls_against_plain_rules(spark):
    rules = [("allow", "com/"), ("block", "example.com/en/"), ("allow", "www.example.com/en/"), ("block", "net/es/")]
    urls = [None, "", "no scheme", "http://Example.COM/en/x", "https://www.example.com/en/", "http://badexample.com/en/", "http://a.net/es", "http://a.net/es/1?u=//x.com/", "ftp://com", "http://x.com:80/", "a://b://c.com/"]
    got = url_filters.judge_urls(spark.createDataFrame(list(enumerate(urls)), "page_id int, url string"), [url_filters.Rule(*r) for r in rules]).orderBy("page_id").collect()
    for url, row in zip(urls, got, strict=True):
        m = re.match(r"(?s).*?://([^/?#]*)([^?#]*)", url or "")
        host, path = (m[1].lower(), m[2]) if m else ("", "")
        fits = [(v, p) for v, p in rules if (host == p.split("/")[0] or host.endswith("." + p.split("/")[0])) and path.startswith("/" + p.split("/", 1)[1])]
        verdict, rule = max(fits, key=lambda x: len(x[1])) if fits else ("allow", None)
        assert (row["host"], row["path"], row["rule"], row["verdict"]) == (host, path, rule, verdict)


def test_wildcards_and_many_rules(spark):
    rules = [url_filters.Rule("block", f"h{i}.org/a*b/") for i in range(500)]
    row = url_filters.judge_urls(spark.createDataFrame([("http://h77.org/a--b/c",)], "url string"), rules).first()
    assert row["rule"] == "h77.org/a*b/" and row["verdict"] == "block"


# ---- 4


def test_fingerprints_against_sets(spark):
    rng = np.random.default_rng(1)
    texts = ["\n".join(f"line {rng.integers(60)} of it." for _ in range(n)) for n in (1, 3, 40, 400, 2, 0)]
    ids = [5, -7, 2**40, 11, 0, 12]
    rows = {r["doc_id"]: r for r in fingerprints.edited_and_next(spark.createDataFrame(list(zip(ids, texts, strict=True)), "doc_id long, text string")).collect()}
    order = sorted(range(6), key=lambda i: ids[i])
    cut = re.compile(fingerprints.PARAGRAPH).findall
    like = lambda a, b: len(a & b) / len(a | b) if a | b else 1.0
    for place, i in enumerate(order):
        text, after = texts[i], texts[order[(place + 1) % 6]]
        q = len(text) // 4
        edited = text[: len(text) - q] + after[:q]
        row = rows[ids[i]]
        assert row["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert row["near_edited"] == pytest.approx(like(set(cut(text)), set(cut(edited))))
        assert row["near_next"] == pytest.approx(like(set(cut(text)), set(cut(after))))


def test_fingerprints_awkward(awkward, nothing):
    rows = fingerprints.edited_and_next(awkward).collect()
    assert len(rows) == len(ROWS) and fingerprints.edited_and_next(nothing).count() == 0
    same = [r for r in rows if r["doc_id"] == 1]
    assert same[0] == same[1]


# ---- 5


def test_open_bins_close_the_fullest():
    bins = packing.OpenBins(10, 2)
    assert [bins.place(n) for n in (7, 6, 8, 4, 3)] == [(0, 0), (1, 0), (2, 0), (1, 6), (3, 0)]


def test_packing_fills_without_gaps(awkward, spark, nothing):
    more = awkward.select("doc_id", "text").union(spark.range(300).select((F.col("id") + 100).alias("doc_id"), F.expr("repeat('some words here ', 1 + CAST(id * 7 % 900 AS INT))").alias("text")))
    rows = packing.pack_documents(more).collect()
    assert packing.pack_documents(nothing).count() == 0
    per = {}
    for r in rows:
        per.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for spans in per.values():
        at = 0
        for offset, length in sorted(spans):
            assert offset == at
            at += length
        assert at <= 1024
    assert len(per) <= 1.1 * sum(r["length"] for r in rows) / 1024 + 4


def test_bins_against_a_plain_best_fit():
    rng = np.random.default_rng(9)
    bins, plain, ids = packing.OpenBins(100, 20), {}, 0
    for length in rng.integers(1, 101, 3000).tolist():
        fits = [(space, b) for b, space in plain.items() if space >= length]
        got, offset = bins.place(length)
        if fits:
            tight = min(fits)[0]
            assert got in plain and plain[got] == tight and offset == 100 - tight
        else:
            if length < 100 and len(plain) == 20:
                least = min(plain.values())
                gone = [b for b, space in plain.items() if space == least and b not in bins.open_ids()]
                assert len(gone) == 1
                del plain[gone[0]]
            assert (got, offset) == (ids, 0)
            plain[got] = 100
            ids += 1
        plain[got] -= length
        if not plain[got]:
            del plain[got]
        assert sorted(plain) == sorted(bins.open_ids())


@pytest.mark.parametrize("partitions", [1, 8, 200])
def test_few_sequences_whatever_the_partitions(spark, partitions):
    pieces = spark.range(4000).select(F.col("id").alias("doc_id"), F.lit(0).alias("piece"), (1 + F.pmod(F.xxhash64("id"), F.lit(1024))).alias("length"), F.lit("mine").alias("offset"))
    rows = packing.pack(pieces, partitions=partitions).select("doc_id", "length", "sequence_id", "offset").toPandas()
    assert len(rows) == rows["doc_id"].nunique() == 4000
    by = rows.sort_values(["sequence_id", "offset"])
    assert (by.groupby("sequence_id")["length"].cumsum() - by["length"] == by["offset"]).all()
    assert rows["sequence_id"].nunique() <= 1.035 * rows["length"].sum() / 1024 + 1


def test_tokens_are_the_tokenizers(spark):
    from tokenizers import Tokenizer

    path, ranks = packing.default_tokenizer()
    exact, fast = Tokenizer.from_file(path), packing._encoder(path, ranks)
    for text in ("Hello  world\n\n x", "a<|endoftext|>b", "don't   stop\t\tnow ", "é à 12345 !!", " lead", "trail ", "\u3000x\u00a0y", ""):
        assert fast(text) == exact.encode(text, add_special_tokens=False).ids
    docs = spark.createDataFrame([(1, "word " * 2500)], "doc_id long, text string")
    pieces = packing.token_pieces(docs, with_ids=True).orderBy("piece").collect()
    ids = [*exact.encode("word " * 2500, add_special_tokens=False).ids, 2]
    assert [t for p in pieces for t in p["ids"]] == ids
    assert [p["length"] for p in pieces[1:]] == [1024] * (len(pieces) - 1)
    assert pieces[0]["ids_crc32"] == zlib.crc32(np.array(ids[: pieces[0]["length"]], "<u4").tobytes())


# ---- 6


def brute_components(rows, size, percent):
    sets = {}
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[i] = {tuple(w[k : k + size]) for k in range(len(w) - size + 1)} or ({tuple(w)} if w else set())
    comp = {i: i for i in sets}
    changed = True
    while changed:
        changed = False
        for a in sets:
            for b in sets:
                if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]) and comp[a] != comp[b]:
                    comp[a] = comp[b] = min(comp[a], comp[b])
                    changed = True
    return {i: (len(sets[i]), comp[i]) for i in sets}


def families(seed, groups, copies):
    rng = np.random.default_rng(seed)
    rows = []
    for _ in range(groups):
        base = [f"w{x}" for x in rng.integers(0, 5000, rng.integers(3, 120))]
        for _ in range(rng.integers(1, copies)):
            own = list(base)
            for _ in range(rng.integers(0, 4)):
                own[rng.integers(len(own))] = f"e{rng.integers(10**6)}"
            rows.append((int(len(rows)), " ".join(own)))
    return [*rows, (900, "Same  words"), (901, "same\twords"), (902, None), (903, "  "), (904, "one")]


@pytest.mark.parametrize("far", [None, 2])
def test_join_is_exact(spark, monkeypatch, far):
    """``far``: so low that most shingles count as frequent and go in blocks of their own."""
    if far:
        plain = signature_join.frequent_slots
        monkeypatch.setattr(signature_join, "frequent_slots", lambda d, s: (np.ones_like(plain(d, s)[0]), 2.0 * signature_join.GROUP_ROWS))
    rows = families(3, 12, 9)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in signature_join.link_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute_components(rows, 4, 85)


def test_all_links_come_out(spark):
    rows = [*families(8, 8, 6), (905, "Same words"), (906, "one")]
    sets = {}
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").lower())
        if w:
            sets.setdefault(frozenset({tuple(w[k : k + 4]) for k in range(len(w) - 3)} or {tuple(w)}), []).append(i)
    expected = {}
    for a, ids in sets.items():
        for b, others in sets.items():
            if min(ids) < min(others) and 100 * len(a & b) >= 85 * len(a | b):
                expected[min(ids), min(others)] = (len(ids), len(others), pytest.approx(len(a & b) / len(a | b)))
    got = {(r["doc_a"], r["doc_b"]): (r["copies_a"], r["copies_b"], r["similarity"]) for r in signature_join.link_pairs(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == expected and len(got) > 5


def test_rows_of_one_id_are_one_document(spark):
    words = lambda a: " ".join(f"w{k}" for k in range(a, a + 40))
    docs = spark.createDataFrame([(1, words(0)), (2, words(0)), (2, words(100)), (3, words(100)), (4, words(200))], "doc_id long, text string")
    assert sorted((r["doc_id"], r["component_id"]) for r in signature_join.link_components(docs).collect()) == [(1, 1), (2, 1), (2, 1), (3, 1), (4, 4)]


@pytest.mark.parametrize("fanout", [2, 8])
def test_trees_lose_nothing(monkeypatch, fanout):
    monkeypatch.setattr(signature_join, "FANOUT", fanout)
    rng = np.random.default_rng(5)
    sets = [set(rng.choice(400, 60, replace=False).tolist()) for _ in range(5)]
    sets = [set(list(s)[: 60 - rng.integers(0, 6)]) | set((1000 + rng.integers(0, 99, rng.integers(0, 6))).tolist()) for s in sets for _ in range(20)]
    sets += [set(sets[0]), {1, 2}, {1, 2, 3}, {7}]  # groups of 100, 2, 1 and 1
    own = [np.sort(signature_join._spread(np.array(sorted(s), np.uint64)) >> np.uint64(4)) for s in sets]
    n = np.array([len(s) for s in sets])
    start = np.array([0, 100, 102, 103])
    group = np.repeat(np.arange(4), [100, 2, 1, 1])
    block = rng.integers(0, 2, len(n))
    for cross in (False, True):
        chunks = signature_join.forest_pairs(start, n, np.arange(len(n)), np.array([int(s[0] >> np.uint64(1)) for s in own]), block, np.full(4, cross), signature_join.bitmaps(own))
        x, y = (np.concatenate(v) for v in zip(*chunks, strict=True))
        found = {tuple(sorted(p)) for p in zip(x.tolist(), y.tolist(), strict=True)}
        true = {(j, i) for i in range(len(n)) for j in range(i) if group[i] == group[j] and (not cross or block[i] != block[j]) and 100 * len(sets[i] & sets[j]) >= 85 * len(sets[i] | sets[j])}
        assert true <= found and len(found) == len(x) < 100 * 99 / 2
        assert all(group[i] == group[j] for i, j in found)


def test_parities_never_tell_more_than_sets_differ():
    rng = np.random.default_rng(13)
    base = np.unique(rng.integers(0, 2**60, 9000, np.uint64))
    sets = [base[:n] if k % 2 else np.unique(np.concatenate([base[: n - n // 10], rng.integers(0, 2**60, n // 10, np.uint64)])) for n in (50, 900, 1100, 1300, 4000, 4200, 9000) for k in range(2)]
    bits, wide = signature_join.bitmaps(sets), [signature_join.wide_parities(s) for s in sets]
    assert [w and len(w) // 8 for w in wide[::2]] == [None, None, 64, 64, 64, 256, 256]
    i, j = (x.reshape(-1) for x in np.meshgrid(np.arange(len(sets)), np.arange(len(sets))))
    differ = np.array([len(np.setxor1d(sets[a], sets[b])) for a, b in zip(i, j, strict=True)])
    narrow = signature_join.ones(bits[i, signature_join.BITMAP_WORDS :] ^ bits[j, signature_join.BITMAP_WORDS :])
    far = signature_join.WideParities(wide).differences(i, j)
    assert (narrow <= differ).all() and (far <= differ).all()
    assert (far[(i // 2 >= 2) & (j // 2 >= 2) & (differ > 0)] > 0).all()


@pytest.mark.parametrize("stretch", [1, 3, 7, 64, 1 << 18])
def test_words_are_hashed_whole(monkeypatch, stretch):
    import pyarrow as pa

    monkeypatch.setattr(signature_join, "STRETCH", stretch)
    rng, seen = np.random.default_rng(stretch), {}
    for _ in range(60):
        texts = ["".join(rng.choice(list("aAbé \t\n\x0b\x1c字"), rng.integers(0, 40))) if rng.random() > 0.1 else None for _ in range(rng.integers(1, 8))]
        hashes, count = signature_join.word_hashes(pa.array(["x", *texts], pa.string()).slice(1))
        words = [(t or "").encode().lower().split() for t in texts]
        assert count.tolist() == [len(w) for w in words]
        assert all(seen.setdefault(w, h) == h for w, h in zip([w for own in words for w in own], hashes.tolist(), strict=True))
    assert len(set(seen.values())) == len(seen) > 100


def test_large_neighbourhoods_go_in_blocks(monkeypatch):
    monkeypatch.setattr(signature_join, "GROUP_ROWS", 10)
    rows = np.zeros(37, signature_join.ENTRY)
    rows["token"], rows["key"] = [1] * 25 + [2] * 5 + [3] * 5 + [4, 5], [*range(25), *range(5), *range(5), 1, 2]
    made = signature_join._neighbourhoods(rows, 1).to_pylist()
    assert sorted(len(r["members"]) for r in made if r["r"] == 1) == [5]  # tokens 2 and 3 make the same one
    blocks = [r for r in made if r["r"] == 3]
    assert sorted(k for r in blocks for k in r["members"]) == list(range(25)) and len({r["g_lo"] for r in blocks}) == 1


def test_join_awkward(awkward, nothing):
    rows = signature_join.link_components(awkward).collect()
    assert len(rows) == len(ROWS) and signature_join.link_components(nothing).count() == 0
    assert all(r["component_id"] == r["doc_id"] for r in rows)


# ---- 7, 8


def test_language_model_is_a_distribution():
    import pandas as pd

    counts = pd.DataFrame([("x", g, 2) for g in ("   a", "  ab", " abc", "abca", "bcab")] + [("y", "   b", 1), ("y", "  bb", 3)], columns=["lang", "gram", "n"])
    model = language_id.fit(counts)
    entropy, n = language_id.cross_entropies(model, ["abcab", "bbbb", None, "??"])
    assert entropy[0, 0] < entropy[0, 1] and entropy[1, 1] < entropy[1, 0]
    assert n.tolist() == [5, 4, 0, 0] and np.isnan(entropy[2:]).all()


def test_probabilities_sum_to_one():
    import pandas as pd

    rng = np.random.default_rng(2)
    text = "".join(rng.choice(list("abcde "), 600))
    counts = pd.Series(["   " + text][0]).to_frame("t")["t"].map(lambda t: [t[i : i + 4] for i in range(len(t) - 3)]).explode().value_counts()
    model = language_id.fit(pd.DataFrame({"lang": "x", "gram": counts.index, "n": counts.to_numpy()}))
    vocabulary = sorted({g[-1] for g in counts.index})
    for history in ("", "a", "abc", "bad", "e c", "qqq"):
        rows = [history + c for c in [*vocabulary, "\u4e00"]]
        points = [np.array([ord(c) for c in r], np.uint32) for r in rows]
        starts = np.concatenate([[0], np.cumsum([len(p) for p in points])])
        logp = language_id._log_probabilities(model, np.concatenate(points), starts)[starts[1:] - 1, 0]
        assert np.exp(logp.astype(np.float64)).sum() == pytest.approx(1, abs=1e-5)


def test_long_texts_go_in_stretches():
    import pandas as pd

    rng = np.random.default_rng(3)
    counts = pd.DataFrame([("xy"[k % 2], "".join(rng.choice(list("abcdefg "), 4)), int(rng.integers(1, 9))) for k in range(900)], columns=["lang", "gram", "n"]).groupby(["lang", "gram"], as_index=False).sum()
    model = language_id.fit(counts)
    texts = ["".join(rng.choice(list("abcdefgh  !"), n)) for n in (0, 1, 5, 300, 2, 0, 77)]
    whole = language_id.cross_entropies(model, texts)
    for size in (1, 3, 50):
        part = language_id.cross_entropies(model, texts, size)
        assert np.allclose(part[0], whole[0], equal_nan=True) and (part[1] == whole[1]).all()


def test_language_awkward(awkward, nothing):
    assert language_id.train(nothing, F.lit(True)) is None
    rows = language_id.score(awkward, language_id.train(awkward, F.lit(True)), keep=["doc_id", "text"]).collect()
    assert len(rows) == len(ROWS)
    for r in rows:
        letters = any(c.isalpha() for c in r["text"] or "")
        assert (r["lang_pred"] == "und") == (not letters) and 0 <= r["score"] <= 1
    assert {r["lang_pred"] for r in language_id.score(awkward, None).collect()} == {"und"}


def prose(rng, first, n_words=60):
    """Words over the twenty letters from ``first`` on, some far more frequent than others."""
    letters_ = [chr(ord(first) + k) for k in range(20)]
    words = ["".join(rng.choice(letters_, rng.integers(2, 9))) for _ in range(40)]
    return lambda: " ".join(words[min(39, int(rng.exponential(12)))] if rng.random() < 0.7 else "".join(rng.choice(letters_, rng.integers(2, 9))) for _ in range(n_words))


def test_languages_with_few_or_copied_texts_are_kept(spark):
    rng = np.random.default_rng(4)
    rows = [(text(), "en") for text in [prose(rng, "a")] for _ in range(250)]
    for k, first in enumerate("αабԱაआก"):  # five texts each
        rows += [(text(), f"rare{k}") for text in [prose(rng, first)] for _ in range(5)]
    text = prose(rng, "가")
    base = text().split()
    copied = [" ".join([*base[:k], "각간", *base[k:]]) for k in range(60)] + [" ".join(base)] * 300
    rows += [(t, "copied") for t in [*copied, *(text() for _ in range(12))]]
    docs = spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "doc_id long, text string, lang string")
    model = language_id.train(docs, F.lit(True))
    assert sorted(np.array(model.languages)[np.isfinite(model.limit)]) == ["en"]
    assert language_id.score(docs, model).filter("rejected AND lang != 'en'").count() == 0
    unlike = spark.createDataFrame([(prose(rng, "a")().replace("e", "zq").replace("i", "xj"),), ("?!",), (None,)], "text string")
    assert [r["rejected"] for r in language_id.score(unlike, model).collect()] == [True, True, True]


def test_without_a_model_texts_with_letters_are_kept(spark):
    docs = spark.createDataFrame([(1, "some words", None), (2, "12 ?!", None), (3, None, None)], "doc_id long, text string, lang string")
    assert language_id.train(docs, F.lit(True)) is None
    assert {r["doc_id"]: r["rejected"] for r in language_id.score(docs, None).collect()} == {1: False, 2: True, 3: True}


def test_quality_separates_and_survives(spark, awkward, nothing):
    good = [(i, f"The quiet house number {i} stands near the river and its old trees.") for i in range(60)]
    bad = [(100 + i, f"BUY!!! NOW!!! {i} $$$ ### CLICK!!!") for i in range(60)]
    docs = spark.createDataFrame(good + bad, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i < 100), 0) for i, _ in good + bad], "doc_id long, quality int, toxic int")
    model = quality_nbsvm.train(docs, labels, F.lit(True))
    rows = quality_nbsvm.score(docs, model).collect()
    assert np.mean([r["predicted"] == int(r["doc_id"] < 100) for r in rows]) > 0.98
    assert len(quality_nbsvm.score(awkward, model).collect()) == len(ROWS)
    assert quality_nbsvm.train(nothing, labels, F.lit(True)) is None
    assert {r["score"] for r in quality_nbsvm.score(awkward, None).collect()} == {0.5}


def test_log_ratios_and_dual_descent_against_plain_solvers():
    rng = np.random.default_rng(7)
    rows = [np.sort(rng.choice(40, rng.integers(3, 12), replace=False)).astype(np.uint16) for _ in range(60)]
    positive = np.array([bool(r.mean() + rng.normal() * 4 > 20) for r in rows])
    ratios = quality_nbsvm.log_ratios(rows, positive)
    size, smooth = 1 << quality_nbsvm.BITS, quality_nbsvm.SMOOTHING
    for f in (0, 7, 39, 4000):
        n = [sum(f in r for r, p in zip(rows, positive, strict=True) if p == c) + smooth for c in (False, True)]
        total = [sum(len(r) for r, p in zip(rows, positive, strict=True) if p == c) + smooth * size for c in (False, True)]
        assert ratios[f] == pytest.approx(np.log(n[1] / total[1]) - np.log(n[0] / total[0]))
    sign, cost = np.where(positive, 1.0, -1.0), 0.5
    x = np.zeros((len(rows), 41))
    for i, r in enumerate(rows):
        x[i, r] = quality_nbsvm.scaled(r, ratios)
    x[:, 40] = 1
    loss = lambda v: v @ v / 2 + cost * np.maximum(0, 1 - sign * (x @ v)).sum()
    w, bias = quality_nbsvm.dual_coordinate_descent(rows, ratios, sign, cost, 3000)
    v, best = np.zeros(41), np.inf
    for step in range(1, 20001):  # plain subgradient descent
        v = v - (v - cost * ((sign * (x @ v) < 1) * sign) @ x) / step
        best = min(best, loss(v))
    assert loss(np.append(w[:40], bias)) <= best * 1.0001 and loss(np.append(w[:40], bias)) >= best * 0.99


# ---- 9


def test_license_places_against_brute_force(spark, awkward, nothing):
    texts = ["", None, "CC BY cc-by CC, by", "GNU General Public License. all rights reserved all rights reserved", "released under the new MIT license", "éall rights reserved", "cc\u212a by"]
    got = license_scan.summarise(license_scan.scan(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"))).orderBy("doc_id").collect()
    phrases = {"cc-by": "cc by", "gpl": "general public license", "reserved": "all rights reserved"}
    for text, row in zip(texts, got, strict=True):
        w = re.findall(license_scan.WORD, re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
        places = [(k, name) for name, p in phrases.items() for k in range(len(w)) if w[k : k + len(p.split())] == p.split()]
        assert (row["n_words"], row["n_base"]) == (len(w), len(places))
        assert (row["first_word"], row["last_word"]) == (min((k for k, _ in places), default=None), max((k for k, _ in places), default=None))
        assert row["base_labels"] == ",".join(sorted({x for _, x in places}))
    assert got[4]["labels"] == "mit"  # a word added moves the diagonal by one
    assert [r["score"] for r in got] == [0, 0, 1, 1, 1, 0, 0]
    rows = license_scan.summarise(license_scan.scan(awkward)).collect()
    assert len(rows) == len(ROWS) and license_scan.summarise(license_scan.scan(nothing)).count() == 0


def brute_spans(text):
    """Labels and best coverage by going through every template's matches in order."""
    w = re.findall(license_scan.WORD, re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    labels, score = set(), 0.0
    for t in (*license_scan.BASE, *license_scan.OTHERS):
        words = t.words()
        k = license_scan.K
        hits = sorted((p, j) for p in range(len(w) - k + 1) for j in range(len(words) - k + 1) if w[p : p + k] == words[j : j + k])
        groups = []
        for d in sorted({p - j for p, j in hits}):
            if groups and not t.exact and d - groups[-1][-1] <= license_scan.SLACK:
                groups[-1].append(d)
            else:
                groups.append([d])
        for g in groups:
            chain = []
            for p, j in [*((p, j) for p, j in hits if p - j in g), (None, -1)]:
                if chain and (p is None or (p != chain[-1][0] and j <= chain[-1][1])):
                    covered = {x for _, y in chain for x in range(y, y + k)}
                    length = chain[-1][0] + k - chain[0][0]
                    if len(covered) == len(words) if t.exact else (len(covered) >= license_scan.COVER * len(words) and length <= license_scan.STRETCH * len(words)):
                        labels.add(t.label)
                        score = max(score, len(covered) / len(words))
                    chain = []
                if not chain or p != chain[-1][0]:
                    chain.append((p, j))
    return ",".join(sorted(labels)), score


def test_license_spans_against_brute_force(spark):
    rng = np.random.default_rng(6)
    texts = ["released under released under the", "released under released under released under the MIT license!", "gpl " * 5, None]
    parts = [t.text for t in (*license_scan.BASE, *license_scan.OTHERS)]
    for _ in range(150):
        words = []
        for _ in range(rng.integers(1, 5)):
            own = parts[rng.integers(len(parts))].split()
            for _ in range(rng.integers(0, 4)):
                at = rng.integers(len(own))
                own[at : at + rng.integers(0, 2)] = [["x", "the", "license", own[0]][rng.integers(4)]] * rng.integers(0, 2)
                own = own or ["x"]
            words += [*own, *["filler"] * rng.integers(0, 3)]
        texts.append(" ".join(words))
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string").withColumns({c: F.lit("mine") for c in ("labels", "gram", "template", "p")})
    got = {r["doc_id"]: (r["labels"], pytest.approx(r["score"])) for r in license_scan.summarise(license_scan.scan(docs.repartition(3))).collect()}
    assert got == {i: brute_spans(t) for i, t in enumerate(texts)}
    assert got[0] == ("", 0) and got[1] == ("mit", 1)


# ---- 10


@pytest.mark.parametrize(
    ("page", "text"),
    [
        (None, ""),
        ("", ""),
        ("plain &amp; simple", "plain & simple"),
        ("<p>one<p>two<br>three", "one\n\ntwo\nthree"),
        ("<ul><li>a<li>b<ol start=3><li>x</ol></ul>", "- a\n- b\n    3. x"),
        ("<table><tr><th>Name<th>Qty<tr><td>Kiwi<td>12</table>", "Name  Qty\nKiwi  12"),
        ("<head><title>t</title><style>x</style><body>seen<script>var a='</p>'</script><i hidden>no</i><b style='DISPLAY : none'>no</b>", "seen"),
        ("<pre>a\n  b</pre>", "a\n  b"),
        ("<div>a</div></span></b>b", "a\nb"),
        ("x <a href='unclosed", "x"),
        ("<div>" * 3000 + "deep", "deep"),
    ],
)
def test_layout(page, text):
    assert html_layout.render(page)[1] == text


ROW = "<tr><td>a<td>b</tr>"


@pytest.mark.parametrize(
    ("page", "text"),
    [
        (f"<table><form>{ROW}</form></table>", "a  b"),
        (f"<table><form>{ROW}<tr><td>long<td>c</tr></form></table>", "a     b\nlong  c"),
        (f"<table><tbody><div>{ROW}</div></tbody></table>", "a  b"),
        (f"<table><center><div>x{ROW}</div></center></table>", "x\na  b"),
        (f"<table><tr><td><table><form>{ROW}</form></table></td><td>c</table>", "a  b  c"),
        (f"x{ROW}y", "x\na  b\ny"),
        (f"<thead>{ROW}</thead>", "a  b"),
        (f"<div>{ROW}{ROW}</div>", "a  b\na  b"),
        ("<tr>x<td>a</td>y<form><td>b</td></form>z</tr>", "x  a  y\n      b\n      z"),
        ("<table><tr><td>a</td><form><td>b</td></form></table>", "a  b"),
    ],
)
def test_rows_come_out_wherever_they_stand(page, text):
    assert html_layout.render(page)[1] == text


@pytest.mark.parametrize(
    ("page", "text"),
    [
        ("<table><tr><td rowspan=2>a<td>b<tr><td>c</table>", "a  b\n   c"),
        ("<table><tr><td colspan=2>head<tr><td>x<td>y</table>", "head\nx  y"),
        ("<table><tr><td>a<td colspan=2>wide cell<td>z<tr><td>1<td>2<td>3<td>4</table>", "a  wide cell  z\n1  2  3  4"),
        ("<table><tr><td>p<br>q<td>r<tr><td>s<td>t</table>", "p  r\nq\ns  t"),
        ("<table><tr><td>p<td>q<br>r<tr><td>long<td>t</table>", "p     q\n      r\nlong  t"),
        ("<table><tr><td rowspan=0>a<td>b<tr><td>c<tr><td>d</table>", "a  b\n   c\n   d"),
        ("<div style='visibility:hidden'>no<b style='visibility: VISIBLE'>yes</b><i>no</i></div>", "yes"),
        ("a <select><option>one<option selected>two</select> b", "a two b"),
        ("<select multiple><option>one<option>two</select>", "one two"),
        ("x <svg><title>no</title><text>label</text><path d='M0'/></svg> y", "x label y"),
        ("x <svg/> y <math><mi>z</mi><annotation>no</annotation></math>", "x y z"),
        ("<map><area alt=q>in a map</map>", "in a map"),
        ("<table><tr><td>" + "w" * 200 + "<td>b<tr><td>c<td>d</table>", "w" * 200 + "  b\nc" + " " * 81 + "d"),
    ],
)
def test_spans_visibility_and_other_vocabularies(page, text):
    assert html_layout.render(page)[1] == text


def test_no_text_of_random_tables_is_lost():
    rng = np.random.default_rng(11)
    tags = ["<table>", "</table>", "<tr>", "</tr>", "<td>", "<td rowspan=2>", "<td colspan=3 rowspan=0>", "</td>", "<th>", "<div>", "</div>", "<p>", "<br>", "<ul>", "<li>", "</ul>", "<tbody>", "<caption>", "<form>"]
    for _ in range(1500):
        words = [f"w{k}" for k in range(12)]
        page = "".join("".join(tags[t] for t in rng.integers(0, len(tags), rng.integers(1, 5))) + w for w in words)
        assert sorted(re.findall(r"w\d+", html_layout.render(page)[1])) == sorted(words), page


def test_extract_keeps_rows(spark):
    pages = spark.createDataFrame([(1, "u", "<title>T</title>x"), (1, "u", "<title>T</title>x"), (None, None, None)], "page_id long, url string, html string")
    rows = html_layout.extract(pages.withColumn("text", F.lit("mine"))).collect()
    assert len(rows) == 3 and rows[0]["title"] == "T" and rows[0]["text"] == "x"
