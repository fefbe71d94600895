"""Fuzzy deduplication: MinHash signatures, buckets, verified pairs, clusters, survivors."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpusloom.functions.hashing import MERSENNE31, md5_int, permutations
from corpusloom.functions.words import tokens
from corpusloom.llm.common import for_python
from corpusloom.operators import set_join
from corpusloom.session import written

HASHES, THRESHOLD = 10, 0.8


def token_sets(docs: DataFrame) -> DataFrame:
    """doc_id, toks (distinct tokens) of documents with a token; other columns stay."""
    return docs.withColumn("toks", F.array_distinct(tokens(F.col("text")))).drop("text").filter(F.size("toks") > 0)


def minhash(toks: Column, k: int = HASHES) -> Column:
    """array<long>: for each hash function the least value over the tokens.  No shuffle; each token is hashed once."""
    ids = F.transform(toks, lambda w: F.pmod(md5_int(w, 8), F.lit(MERSENNE31)))
    family = F.array(*[F.struct(F.lit(a).cast("long").alias("a"), F.lit(b).cast("long").alias("b")) for a, b in permutations(k)])
    return F.element_at(F.transform(F.array(ids), lambda own: F.transform(family, lambda h: F.array_min(F.transform(own, lambda x: (h["a"] * x + h["b"]) % MERSENNE31)))), 1)


def signatures(docs: DataFrame, k: int = HASHES) -> DataFrame:
    """sig (the values of ``minhash``) of documents with a token, in place of the text; a task hashes a word once for all its documents."""
    for_python(docs.sparkSession)
    keep = [c for c in docs.columns if c != "text"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[bytes, int] = {}
        for batch in batches:
            sig = set_join.minhashes(batch.column(0), k, seen)
            full = pa.array([s is not None for s in sig], pa.bool_())
            values = np.frombuffer(b"".join(s for s in sig if s is not None), np.uint32).astype(np.int64)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, len(values) + 1, k, dtype=np.int32)), pa.array(values))
            yield pa.RecordBatch.from_arrays([*[c.filter(full) for c in batch.columns[1:]], lists], [*keep, "sig"])

    own = docs.select(F.lower(F.coalesce("text", F.lit(""))).alias("text"), *keep)
    return own.mapInArrow(run, "".join(f"`{c}` {t}, " for c, t in own.dtypes[1:]) + "sig array<long>")


def buckets(signed: DataFrame, bands: int = HASHES, rows: int = 1, scope: list[str] | None = None) -> DataFrame:
    """One row a document and band: scope, band, value, doc_id."""
    each = F.transform(F.sequence(F.lit(0), F.lit(bands - 1)), lambda b: F.array_join(F.slice("sig", b * rows + 1, rows).cast("array<string>"), "-"))
    return signed.select("doc_id", *(scope or []), F.posexplode(each).alias("band", "value"))


def candidates(signed: DataFrame, bands: int = HASHES, rows: int = 1, scope: list[str] | None = None) -> DataFrame:
    """Distinct pairs (a < b) that share a bucket of the same scope."""
    own = buckets(signed, bands, rows, scope)
    keys = ["band", "value", *(scope or [])]
    other = own.withColumnRenamed("doc_id", "b")
    return own.withColumnRenamed("doc_id", "a").join(other, keys).filter("a < b").select("a", "b").distinct()


def bucket_members(signed: DataFrame, bands: int = HASHES, rows: int = 1) -> DataFrame:
    """band, value, first (least id of the bucket), n_links, doc_id: the candidate pairs as their buckets, whose size no join squares."""
    own = buckets(written(signed, "signatures"), bands, rows)  # asked for twice
    each = own.groupBy("band", "value").agg(F.min("doc_id").alias("first"), (F.count(F.lit(1)) - 1).alias("n_links")).filter("n_links > 0")
    return own.join(each, ["band", "value"])


def alike(signed: DataFrame, least: float = THRESHOLD, bands: int = HASHES, rows: int = 1, scope: list[str] | None = None) -> DataFrame:
    """Candidates whose set sizes allow the threshold, from a join on the class of the size too.

    Classes are powers of 1 / least, so sets that can be alike differ by one
    class at most: each row waits in its own class and asks in that and the next
    lower one, and documents of other sizes never meet.  signed has toks and sig.
    """
    size = F.size("toks")
    level = F.floor(F.ln(size.cast("double")) / F.lit(-math.log(least) * (1 + 1e-9))).cast("int")
    own = buckets(signed.withColumns({"n": size, "level": level}), bands, rows, [*(scope or []), "n", "level"])
    asks = own.select(F.col("doc_id").alias("y"), F.col("n").alias("n_y"), F.col("level").alias("own"), F.explode(F.array(F.col("level"), F.col("level") - 1)).alias("level"), "band", "value", *(scope or []))
    met = own.withColumnRenamed("doc_id", "x").join(asks, ["band", "value", "level", *(scope or [])])
    once = (F.col("own") > F.col("level")) | (F.col("x") < F.col("y"))
    fits = F.least("n", "n_y") >= least * F.greatest("n", "n_y") - 1e-9
    return met.filter(once & fits & (F.col("x") != F.col("y"))).select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()


def near_pairs(docs: DataFrame, least: float = THRESHOLD, scope: list[str] | None = None) -> DataFrame:
    """a, b, jaccard of the pairs that share a minhash and reach the threshold, within a scope; between representatives of equal sets, and each copy with its representative.

    The minhashes are looked at on the pairs that the exact join finds, as a
    bucket of one band grows with the square of the documents.
    """
    return set_join.pairs_of_representatives(set_join.linked(docs, round(100 * least), keep=scope), scope)


def ml_pairs(docs: DataFrame, least: float = THRESHOLD, n_features: int = 1 << 18) -> DataFrame:
    """The same with the ML library's MinHash: pairs that share one of its hashes, which are taken for the documents of a link alone."""
    from pyspark.ml import Pipeline
    from pyspark.ml.feature import HashingTF, MinHashLSH, Tokenizer

    found = set_join.pairs_of_representatives(set_join.linked(docs, round(100 * least), sketch=False))
    met = written(found, "ml_pairs")
    far = met.filter("jaccard < 1")
    own = docs.select("doc_id", "text").join(far.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct(), "doc_id")
    fitted = Pipeline(stages=[Tokenizer(inputCol="text", outputCol="words"), HashingTF(inputCol="words", outputCol="features", numFeatures=n_features, binary=True), MinHashLSH(inputCol="features", outputCol="hashes", numHashTables=HASHES, seed=42)]).fit(docs)
    hashed = written(fitted.transform(own).select("doc_id", "hashes"), "ml_hashes")
    side = lambda s: hashed.select(F.col("doc_id").alias(s), F.col("hashes").alias(f"h_{s}"))
    same = F.exists(F.zip_with("h_a", "h_b", lambda x, y: x == y), lambda x: x)
    return far.join(side("a"), "a").join(side("b"), "b").filter(same).select("a", "b", "jaccard").unionByName(met.filter("jaccard = 1"))


def connected_components(edges: DataFrame) -> DataFrame:
    """doc_id, cluster (least id reachable).  Labels move to neighbours and jump to their own label; rounds grow with the log of the diameter."""
    both = written(edges.select("a", "b").union(edges.select("b", "a")).distinct())
    labels = both.groupBy(F.col("a").alias("doc_id")).agg(F.least(F.min("b"), F.first("a")).alias("cluster"))
    while True:
        labels = written(labels)
        near = both.join(labels.select(F.col("doc_id").alias("b"), F.col("cluster").alias("c")), "b").groupBy(F.col("a").alias("doc_id")).agg(F.min("c").alias("c"))
        low = labels.join(near, "doc_id").select("doc_id", F.col("cluster").alias("was"), F.least("cluster", "c").alias("low"))
        jumped = low.join(labels.select(F.col("doc_id").alias("low"), F.col("cluster").alias("far")), "low", "left").select("doc_id", "was", F.least("low", F.coalesce("far", "low")).alias("cluster"))
        moved = written(jumped)
        labels = moved.select("doc_id", "cluster")
        if not moved.filter("was != cluster").limit(1).count():
            return labels


def keep_representative(docs: DataFrame, clusters: DataFrame) -> DataFrame:
    """Of each cluster the least id stays; documents in no cluster stay."""
    return docs.join(clusters.filter("doc_id != cluster").select("doc_id"), "doc_id", "left_anti")


def drop_later(docs: DataFrame, edges: DataFrame) -> DataFrame:
    """Pairwise rule: a document with an earlier near copy goes."""
    return docs.join(edges.select(F.col("b").alias("doc_id")).distinct(), "doc_id", "left_anti")


def fuzzy_subtract(target: DataFrame, reference: DataFrame, least: float = THRESHOLD) -> DataFrame:
    """Documents of the target without a near copy in the reference."""
    both = target.select("doc_id", "text", F.lit(False).alias("refers")).unionByName(reference.select("doc_id", "text", F.lit(True).alias("refers")))
    found = set_join.linked(both, round(100 * least), keep=["refers"])
    near = set_join.keys_near(found, found.members.filter("refers").select("key").distinct())
    return target.join(found.members.filter("NOT refers").join(near, "key", "left_semi").select("doc_id").distinct(), "doc_id", "left_anti")


def minhash_quality(docs: DataFrame, least: float = THRESHOLD) -> DataFrame:
    """tp, fp, fn of the pairs that share a minhash, against all pairs that reach the threshold; equal sets share all minhashes."""
    found = set_join.linked(docs, round(100 * least))
    copies = lambda s: found.classes.select(F.col("key").alias(s), F.col("copies").alias(f"n_{s}"))
    pairs = found.links.join(copies("a"), "a").join(copies("b"), "b").select("met", (F.col("n_a") * F.col("n_b")).alias("n"))
    within = found.classes.select(F.lit(True).alias("met"), F.expr("copies * (copies - 1) DIV 2").alias("n"))
    total = lambda c: F.coalesce(F.sum(F.when(c, F.col("n"))), F.lit(0).cast("long"))
    return pairs.unionByName(within).agg(total(F.col("met")).alias("tp"), F.lit(0).cast("long").alias("fp"), total(~F.col("met")).alias("fn"))


def shrinkage(before: DataFrame, after: DataFrame, by: str = "corpus") -> DataFrame:
    """Size before and after by collection, the loss, and the mean loss over collections."""
    from pyspark.sql import Window

    first = before.groupBy(by).agg(F.count(F.lit(1)).alias("n_before"))
    last = after.groupBy(by).agg(F.count(F.lit(1)).alias("n_after"))
    loss = 1 - F.coalesce("n_after", F.lit(0)) / F.col("n_before")
    return first.join(last, by, "left").select(by, "n_before", F.coalesce("n_after", F.lit(0)).alias("n_after"), F.round(loss, 6).alias("loss"), F.round(F.avg(loss).over(Window.partitionBy()), 6).alias("mean_loss"))
