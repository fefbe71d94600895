"""Exact similarity join of documents on their sets of tokens.

1. Documents with equal sets are one class, known by 64 bits of the set's digest;
   tokens count as equal by 60 bits.
2. Tokens have one global order, rare ones first, from a count table of fixed
   size.  Sets that reach the threshold share enough of the first
   ``n - ceil(t n) + 1`` tokens of each, the prefix.
3. Sizes fall into levels, powers of the inverse threshold, so sets that can
   link are in one level or in two next to each other.  A task joins the prefixes
   of two blocks, each of one level, and counts the common tokens of every pair
   at once, so a pair leaves its task once whatever it shares.  Parities of the
   tokens on so many bits as the set has tokens then bound the difference from below.
4. What counts and parities leave is verified on the whole sets, which travel once for
   each pair of blocks and not once for each pair of documents.

No bucket is capped: a level of many classes is dealt to blocks, and every pair
of blocks is a task.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpusloom.functions.hashing import MERSENNE31, permutations
from corpusloom.llm.common import arrow_batches, dropped, released, written
from corpusloom.llm.signature_join import needed, prefix_length, set_digest, shingles

SLOT_BITS, PAGE = 20, 1 << 14
#: Classes of a level and tokens of their prefixes in one block, common places looked at together, bits of parities at least and at most, pairs whose parities are compared together.
BLOCK_ROWS, BLOCK_TOKENS, PLACES, LEAST_BITS, MOST_BITS, PAIRS = 1 << 15, 1 << 23, 1 << 20, 64, 2048, 1 << 15
BROADCAST_IDS, BATCH_ROWS, KEPT_WORDS = 1_000_000, 512, 1 << 19
TASK = ["lo", "hi", "i", "j"]
HASHES = 10


@dataclass(frozen=True)
class Linked:
    """members: key, doc_id and kept columns of every document with a token.  classes: key, rep (least id), copies.  links: a, b (keys), jaccard, and met: they share a minhash."""

    members: DataFrame
    classes: DataFrame
    links: DataFrame


def token_levels(docs: DataFrame) -> np.ndarray:
    """For each slot of the token hashes the doublings of its count, 15 at most."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(1 << SLOT_BITS, np.int64)
        for batch in batches:
            values, _ = shingles(batch.column(0), 1)
            counts += np.bincount((values >> np.uint64(64 - SLOT_BITS)).astype(np.int64), minlength=1 << SLOT_BITS)
        for page, own in enumerate(counts.reshape(-1, PAGE)):
            used = np.flatnonzero(own)
            if len(used):
                yield pa.RecordBatch.from_arrays([pa.array([page], pa.int32()), pa.array([used.astype("<u2").tobytes()], pa.binary()), pa.array([own[used].astype("<u4").tobytes()], pa.binary())], ["page", "slots", "counts"])

    def page(rows: pd.DataFrame) -> pd.DataFrame:
        total = np.zeros(PAGE, np.int64)
        for slots, counts in zip(rows["slots"], rows["counts"], strict=True):
            total[np.frombuffer(slots, "<u2")] += np.frombuffer(counts, "<u4")
        return pd.DataFrame({"page": rows["page"].iloc[:1], "levels": [np.minimum(np.log2(np.maximum(total, 1)), 15).astype(np.uint8).tobytes()]})

    levels = np.zeros(1 << SLOT_BITS, np.uint8)
    for r in docs.select("text").mapInArrow(run, "page int, slots binary, counts binary").groupBy("page").applyInPandas(page, "page int, levels binary").collect():  # a byte a slot
        levels[r["page"] * PAGE : (r["page"] + 1) * PAGE] = np.frombuffer(r["levels"], np.uint8)
    return levels


def token_sets(texts: pa.Array, levels: np.ndarray) -> list[np.ndarray]:
    """Each text's distinct tokens in the global order: 4 bits of level, 60 bits of hash."""
    values, starts = shingles(texts, 1)
    placed = (levels[(values >> np.uint64(64 - SLOT_BITS)).astype(np.int64)].astype(np.uint64) << np.uint64(60)) | (values >> np.uint64(4))
    return [np.unique(placed[a:b]) for a, b in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True)]


def minhashes(texts: pa.Array, k: int, seen: dict[bytes, int]) -> list[bytes | None]:
    """The k least values of each text's tokens, as 32-bit numbers; the same family as ``dedup.minhash``."""
    out: list[bytes | None] = []
    a, b = np.array(permutations(k), np.int64).T[:, :, None]
    for text in texts.to_pylist():
        words = set((text or "").encode().split())
        if not words:
            out.append(None)
            continue
        if len(seen) > KEPT_WORDS:
            seen.clear()
        own = np.empty(len(words), np.int64)
        for n, w in enumerate(words):
            x = seen.get(w)
            if x is None:
                x = seen[w] = int.from_bytes(hashlib.md5(w).digest()[:4], "big") % MERSENNE31
            own[n] = x
        out.append(((a * own + b) % MERSENNE31).min(axis=1).astype(np.uint32).tobytes())
    return out


def parities(own: np.ndarray) -> bytes:
    """For each bit whether an odd number of tokens falls on it; as many bits as tokens, to the next power of two."""
    bits = min(max(1 << (len(own) - 1).bit_length(), LEAST_BITS), MOST_BITS) if len(own) else LEAST_BITS
    odd = np.bincount((own & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def _signed(docs: DataFrame, levels: np.ndarray, percent: int, sketch: bool, keep: list[str]) -> DataFrame:
    """doc_id, key, n, prefix (32-bit hashes), odd (parities), sig, and the kept columns, of every document with a token."""
    shared = docs.sparkSession.sparkContext.broadcast(levels)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[bytes, int] = {}
        for batch in batches:
            sets = token_sets(batch.column(1), shared.value)
            sig = minhashes(batch.column(1), HASHES, seen) if sketch else [None] * len(sets)
            prefix = [((s[: prefix_length(len(s), percent)] << np.uint64(4)) >> np.uint64(32)).astype("<u4").tobytes() for s in sets]
            full = pa.array([len(s) > 0 for s in sets])
            columns = [batch.column(0), pa.array([set_digest(s) for s in sets], pa.int64()), pa.array([len(s) for s in sets], pa.int64()), pa.array(prefix, pa.binary()), pa.array([parities(s) for s in sets], pa.binary()), pa.array(sig, pa.binary()), *batch.columns[2:]]
            yield pa.RecordBatch.from_arrays([c.filter(full) for c in columns], ["doc_id", "key", "n", "prefix", "odd", "sig", *keep])

    own = docs.select("doc_id", "text", *keep)
    return own.mapInArrow(run, "doc_id long, key long, n long, prefix binary, odd binary, sig binary" + "".join(f", {c} {t}" for c, t in own.dtypes[2:]))


def _flat(blobs: pd.Series, kind: str) -> tuple[np.ndarray, np.ndarray]:
    """All numbers one after the other, and how many each row has."""
    size = np.dtype(kind).itemsize
    return np.frombuffer(b"".join(blobs), kind), np.array([len(b) // size for b in blobs], np.int64)


def _ranges(first: np.ndarray, count: np.ndarray) -> np.ndarray:
    """first, first + 1, ... of every range, one after the other."""
    return np.repeat(first - np.cumsum(count) + count, count) + np.arange(int(count.sum()))


def _shortened(tokens: np.ndarray, p: np.ndarray, n: np.ndarray, least: int, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Prefixes as long as partners of so many tokens or more need them: a larger partner must share more, so fewer places tell."""
    partner = np.maximum(-(-percent * n // 100), least)
    short = np.clip(n - needed(n, partner, percent) + 1, 0, p)
    return tokens[_ranges(np.cumsum(p) - p, short)], short


def _folded(blobs: pd.Series, size: int) -> np.ndarray:
    """A row of 64-bit words each: parities of so many bytes, from wider ones by folding; narrower ones are left empty."""
    out = np.zeros((len(blobs), size // 8), np.uint64)
    lengths = np.array([len(x) for x in blobs], np.int64)
    for k in np.unique(lengths[lengths >= size]):
        own = np.flatnonzero(lengths == k)
        words = np.frombuffer(b"".join(blobs.iloc[own]), "<u8").reshape(len(own), -1, size // 8)
        out[own] = np.bitwise_xor.reduce(words, axis=1)
    return out


class Parities:
    """Of two sides of a task, folded once for each width."""

    def __init__(self, left: pd.Series, right: pd.Series) -> None:
        self.widths = tuple(np.array([len(v) for v in side], np.int64) for side in (left, right))
        self.folds = {k: (_folded(left, k), _folded(right, k)) for k in np.unique(np.concatenate(self.widths)).tolist()}

    def near(self, x: np.ndarray, y: np.ndarray, most: np.ndarray) -> np.ndarray:
        """Whether each pair may differ by so many tokens at most: every odd bit of the exclusive or stands for one at least."""
        both, ok = np.minimum(self.widths[0][x], self.widths[1][y]), np.zeros(len(x), bool)
        for k, (a, b) in self.folds.items():
            own = np.flatnonzero(both == k)
            for at in range(0, len(own), PAIRS):
                part = own[at : at + PAIRS]
                ok[part] = np.bitwise_count(a[x[part]] ^ b[y[part]]).sum(axis=1, dtype=np.int64) <= most[part]
        return ok


def common_prefixes(left: pd.DataFrame, right: pd.DataFrame, percent: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Places (x in left, y in right) of the pairs whose prefixes leave a link possible."""
    a, p = _flat(left["prefix"], "<u4")
    b, q = _flat(right["prefix"], "<u4")
    n, m = left["n"].to_numpy(), right["n"].to_numpy()
    a, p = _shortened(a, p, n, int(m.min()), percent)
    b, q = _shortened(b, q, m, int(n.min()), percent)
    order = np.argsort(b, kind="stable")
    owner, b = np.repeat(np.arange(len(q), dtype=np.int32), q)[order], b[order]
    del order
    ends = np.concatenate([[0], np.cumsum(p)])
    lo = np.searchsorted(b, a, "left")  # once for the block, whatever is looked at together
    met = np.searchsorted(b, a, "right") - lo
    places = np.concatenate([[0], np.cumsum(met)])[ends]  # before each row
    begin = 0
    while begin < len(p):
        stop = max(int(np.searchsorted(places, places[begin] + PLACES, "right")) - 1, begin + 1)
        own = slice(int(ends[begin]), int(ends[stop]))
        row = np.repeat(np.repeat(np.arange(stop - begin), p[begin:stop]), met[own])
        cell = row * len(q) + owner[_ranges(lo[own], met[own])]
        del row
        if len(cell) * 4 < (stop - begin) * len(q):
            cell, count = np.unique(cell, return_counts=True)
        else:
            dense = np.bincount(cell, minlength=(stop - begin) * len(q))
            cell = np.flatnonzero(dense)
            count = dense[cell]
        x, y = cell // len(q) + begin, cell % len(q)
        least = needed(n[x], m[y], percent)
        ok = (np.minimum(n[x], m[y]) >= least) & (count + np.maximum(n[x] - p[x], m[y] - q[y]) >= least)
        yield x[ok].astype(np.int32), y[ok].astype(np.int32)
        begin = stop


def _pairs(classes: DataFrame, percent: int) -> DataFrame:
    """lo, hi, i, j (the task), a, b (keys) of the pairs that prefixes leave."""
    level = F.floor(F.ln(F.col("n").cast("double")) / F.lit(-math.log(percent / 100) * (1 + 1e-9))).cast("int")
    named = classes.select("key", "n", "prefix", "odd", level.alias("level"))
    rows = {r["level"]: (r["n"], r["size"] // 4) for r in named.groupBy("level").agg(F.count(F.lit(1)).alias("n"), F.sum(F.length("prefix")).alias("size")).collect()}
    if not rows:
        return classes.sparkSession.createDataFrame([], "lo int, hi int, i int, j int, a long, b long")
    blocks = {k: max(-(-c // BLOCK_ROWS), -(-size // BLOCK_TOKENS)) for k, (c, size) in rows.items()}
    parts = F.create_map(*[F.lit(x) for k, r in blocks.items() for x in (k, r)])
    at = lambda k: F.coalesce(F.element_at(parts, k), F.lit(0))
    every = lambda k: F.filter(F.sequence(F.lit(0), at(k)), lambda x: x < at(k))
    dealt = named.withColumn("own", F.pmod(F.xxhash64("key"), at(F.col("level"))).cast("int"))

    def task(lo: Column, hi: Column, i: Column, j: Column, right: Column) -> Column:
        return F.struct(lo.alias("lo"), hi.alias("hi"), i.alias("i"), j.alias("j"), right.alias("right"))

    here, own = F.col("level"), F.col("own")
    tasks = F.concat(
        F.transform(every(here), lambda x: task(here, here, F.least(own, x), F.greatest(own, x), own > x)),
        F.transform(every(here + 1), lambda x: task(here, here + 1, own, x, F.lit(False))),
        F.transform(every(here - 1), lambda x: task(here - 1, here, x, own, F.lit(True))),
    )
    spread = dealt.select("key", "n", "prefix", "odd", F.explode(tasks).alias("t")).select(*[f"t.{c}" for c in TASK], "t.right", "key", "n", "prefix", "odd")

    def join(rows: pd.DataFrame) -> pd.DataFrame:
        alone = rows["lo"].iat[0] == rows["hi"].iat[0] and rows["i"].iat[0] == rows["j"].iat[0]
        left, right = (rows, rows) if alone else (rows[~rows["right"]], rows[rows["right"]])
        found = [(np.zeros(0, np.int32), np.zeros(0, np.int32))]
        if len(left) and len(right):
            n, m, odd = left["n"].to_numpy(), right["n"].to_numpy(), Parities(left["odd"], right["odd"])
            for x, y in common_prefixes(left, right, percent):
                if alone:
                    once = x < y
                    x, y = x[once], y[once]
                ok = odd.near(x, y, n[x] + m[y] - 2 * needed(n[x], m[y], percent))
                found.append((x[ok], y[ok]))
        x, y = (np.concatenate(v) for v in zip(*found, strict=True))
        out = pd.DataFrame({"a": left["key"].to_numpy()[x], "b": right["key"].to_numpy()[y]})
        return out.assign(**{c: np.full(len(x), rows[c].iat[0], np.int32) for c in TASK})[[*TASK, "a", "b"]]

    return spread.groupBy(*TASK).applyInPandas(join, "lo int, hi int, i int, j int, a long, b long")


def _verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """a, b, jaccard, met of the pairs that reach the threshold.  sets: key, toks, sig."""
    spread = pairs.select(*TASK, F.explode(F.array("a", "b")).alias("key")).distinct().join(sets, "key")
    spread = spread.toDF(*[f"{c}_" if c in TASK else c for c in spread.columns])

    def run(asked: pd.DataFrame, known: pd.DataFrame) -> pd.DataFrame:
        out = {"a": [], "b": [], "jaccard": [], "met": []}
        if len(asked) and len(known):
            known = known.set_index("key")
            toks, size = _flat(known["toks"], "<u8")
            names, toks = np.unique(toks, return_inverse=True)
            first = np.cumsum(size) - size
            sig = None if known["sig"].isna().any() else np.stack([np.frombuffer(s, "<u4") for s in known["sig"]])
            mark = np.zeros(len(names), bool)
            x, y = known.index.get_indexer(asked["a"]), known.index.get_indexer(asked["b"])
            by = np.argsort(x, kind="stable")
            x, y = x[by], y[by]
            cuts = np.flatnonzero(np.concatenate([[True], x[1:] != x[:-1]])).tolist() + [len(x)]
            for s, e in zip(cuts[:-1], cuts[1:], strict=True):
                k = x[s]
                own = toks[first[k] : first[k] + size[k]]
                mark[own] = True
                for at in range(s, e, 4096):
                    others = y[at : min(at + 4096, e)]
                    hits = mark[toks[_ranges(first[others], size[others])]]
                    common = np.add.reduceat(hits, np.cumsum(size[others]) - size[others], dtype=np.int64)
                    total = size[k] + size[others] - common
                    ok = 100 * common >= percent * total
                    others = others[ok]
                    out["a"].append(np.full(len(others), known.index[k]))
                    out["b"].append(known.index.to_numpy()[others])
                    out["jaccard"].append(common[ok] / total[ok])
                    out["met"].append(np.ones(len(others), bool) if sig is None else (sig[others] == sig[k]).any(axis=1))
                mark[own] = False
        kinds = {"a": np.int64, "b": np.int64, "jaccard": np.float64, "met": bool}
        return pd.DataFrame({c: np.concatenate([np.zeros(0, t), *out[c]]).astype(t) for c, t in kinds.items()})

    return pairs.groupBy(*TASK).cogroup(spread.groupBy(*[f"{c}_" for c in TASK])).applyInPandas(run, "a long, b long, jaccard double, met boolean")


def linked(docs: DataFrame, percent: int, sketch: bool = True, keep: list[str] | None = None) -> Linked:
    """All links of at least so many hundredths between the token sets of docs (doc_id, text).

    sketch: links also tell whether the two sets share one of ten minhashes.
    """
    spark = docs.sparkSession
    keep = keep or []
    docs = docs.select("doc_id", F.lower(F.coalesce("text", F.lit(""))).alias("text"), *keep)
    with arrow_batches(spark, BATCH_ROWS):
        levels = token_levels(docs)
        signed = written(_signed(docs, levels, percent, sketch, keep), "token_sets")
        classes = written(signed.groupBy("key").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies"), F.first("n").alias("n"), F.first("prefix").alias("prefix"), F.first("odd").alias("odd"), F.first("sig").alias("sig")), "token_classes")
        released(spark)
        pairs = written(_pairs(classes, percent), "token_pairs")
        released(spark)
        ids = classes.join(pairs.select(F.explode(F.array("a", "b")).alias("key")).distinct(), "key", "left_semi").select("key", F.col("rep").alias("doc_id"), "sig")
        few = ids.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS
        wanted = docs.select("doc_id", "text").join(F.broadcast(ids) if few else ids, "doc_id").select("key", "sig", "text")
        shared = spark.sparkContext.broadcast(levels)

        def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                sets = token_sets(batch.column(2), shared.value)
                same = pa.array([set_digest(s) == key for s, key in zip(sets, batch.column(0).to_pylist(), strict=True)], pa.bool_())  # an id that stands for several texts brings others too
                columns = [batch.column(0), batch.column(1), pa.array([s.tobytes() for s in sets], pa.binary())]
                yield pa.RecordBatch.from_arrays([c.filter(same) for c in columns], ["key", "sig", "toks"])

        sets = wanted.mapInArrow(whole, "key long, sig binary, toks binary")
        links = written(_verified(pairs, sets, percent), "token_links")
        dropped(pairs)
        released(spark)
    return Linked(signed.select("key", "doc_id", *keep), classes.select("key", "rep", "copies"), links)


def pairs_of_representatives(found: Linked, scope: list[str] | None = None) -> DataFrame:
    """a, b, jaccard: links between the least ids of different sets, and each further copy with the least id of its set.

    Of links that share a minhash; with a scope, of documents of one scope, each
    with its own least ids.
    """
    scope = scope or []
    reps = found.members.groupBy("key", *scope).agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies")) if scope else found.classes
    side = lambda s: reps.select(F.col("key").alias(s), F.col("rep").alias(f"rep_{s}"), *scope)
    both = found.links.filter("met").join(side("a"), "a").join(side("b"), ["b", *scope])
    far = both.select(F.least("rep_a", "rep_b").alias("a"), F.greatest("rep_a", "rep_b").alias("b"), "jaccard")
    copies = found.members.join(reps.filter("copies > 1"), ["key", *scope]).filter("doc_id != rep").select(F.col("rep").alias("a"), F.col("doc_id").alias("b"), F.lit(1.0).alias("jaccard"))
    return far.unionByName(copies)


def keys_near(found: Linked, keys: DataFrame) -> DataFrame:
    """key of the classes given and of those linked with one of them."""
    links = found.links.filter("met")
    far = links.join(keys.withColumnRenamed("key", "b"), "b").select("a").union(links.join(keys.withColumnRenamed("key", "a"), "a").select("b"))
    return keys.select("key").union(far.withColumnRenamed("a", "key")).distinct()
