"""Decontamination: colliding N-grams, common-gram exemption, excision, pieces.

The text is probed where it is read: its grams are exploded and meet the
benchmark's grams in a broadcast join, so grams that miss never leave the task.
Only hits (ids and places) are shuffled; offsets are worked out for documents
with a hit alone.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from corpusloom.functions.words import MARKS, gram_words, grams, plain_words, raw_words
from corpusloom.session import written

#: Distinct benchmark grams that may be broadcast; more are joined by a shuffle.
BROADCAST_GRAMS = 10_000_000
#: Documents with a hit whose places may be broadcast, so that no text is shuffled.
BROADCAST_DOCS = 200_000
#: Ids alone that may be broadcast.
BROADCAST_IDS = 1_000_000


@dataclass(frozen=True)
class Config:
    n: int = 13
    window: int = 200
    side: str = "each"  #: ``each`` side of the gram, or ``total`` for half of the window on each
    max_docs: int = 10
    min_chars: int = 200
    max_pieces: int = 10
    count: str = "before"  #: pieces are counted ``before`` or ``after`` short ones go
    policy: str = "excise"  #: or ``whole_doc``
    skip_longer_than: int | None = None  #: the defect: longer documents are left as they are


def small(df: DataFrame, most: int = BROADCAST_GRAMS) -> DataFrame:
    """Broadcast only what a count has shown to be small."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def words(docs: DataFrame) -> DataFrame:
    """doc_id, pos, word, start, end_ in characters of the original text (a report; the pipeline does not explode words)."""
    raw = docs.select("doc_id", F.posexplode(raw_words(F.col("text"))).alias("pos", "piece"))
    before = Window.partitionBy("doc_id").orderBy("pos").rowsBetween(Window.unboundedPreceding, -1)
    placed = raw.withColumn("start", F.coalesce(F.sum(F.length("piece") + 1).over(before), F.lit(0)))
    from corpusloom.functions.words import normalised

    return placed.select("doc_id", F.col("pos").cast("long").alias("pos"), normalised(F.col("piece")).alias("word"), F.col("start").cast("long").alias("start"), (F.col("start") + F.length("piece")).cast("long").alias("end_")).filter("word != ''")


def document_grams(docs: DataFrame, n: int, key: str = "doc_id", marks: str = MARKS) -> DataFrame:
    """key, pos, gram of every place."""
    split = docs.select(key, plain_words(F.col("text"), marks).alias("words"))  # a column of its own: inside the lambda it would be computed for each gram
    return split.select(key, F.posexplode(grams(F.col("words"), n)).alias("pos", "gram"))


def bench_grams(bench: DataFrame, n: int, marks: str = MARKS) -> DataFrame:
    return document_grams(bench, n, "item_id", marks).select("gram").distinct()


def collisions(docs: DataFrame, bench: DataFrame, n: int = 13) -> DataFrame:
    """doc_id, pos (of the gram among the normalised words), gram."""
    return document_grams(docs, n).join(small(bench_grams(bench, n)), "gram").select("doc_id", "pos", "gram")


def common_grams(hits: DataFrame, max_docs: int = 10) -> DataFrame:
    """gram, n_docs of colliding grams in more documents than allowed, counted over hits alone."""
    return hits.select("gram", "doc_id").distinct().groupBy("gram").agg(F.count(F.lit(1)).alias("n_docs")).filter(F.col("n_docs") > max_docs)


def exempt(hits: DataFrame, max_docs: int = 10) -> DataFrame:
    return hits.join(common_grams(hits, max_docs), "gram", "left_anti")


def located(docs: DataFrame, hits: DataFrame, n: int = 13) -> DataFrame:
    """doc_id, n_chars, pos, start, end_: where each hit's gram stands, in characters of the original text."""
    places = hits.groupBy("doc_id").agg(F.array_sort(F.collect_set("pos")).alias("places"))
    touched = docs.select("doc_id", "text").join(small(places, BROADCAST_DOCS), "doc_id").withColumns({"raw": raw_words(F.col("text")), "named": gram_words(F.col("text"))})

    def upto(i: Column) -> Column:
        """Characters before raw piece i."""
        return F.when(i > 0, F.length(F.array_join(F.slice("raw", 1, i), " ")) + 1).otherwise(0)

    def place(p: Column) -> Column:
        first, last = F.element_at("named", p + 1)["i"], F.element_at("named", p + n)["i"]
        return F.struct(p.alias("pos"), upto(first).alias("start"), F.length(F.array_join(F.slice("raw", 1, last + 1), " ")).alias("end_"))

    return touched.select("doc_id", F.length("text").alias("n_chars"), F.explode(F.transform("places", place)).alias("s")).select("doc_id", "n_chars", "s.pos", "s.start", "s.end_")


def merged(places: DataFrame, reach: int | Column) -> DataFrame:
    """doc_id, span_no, start, end_, n_chars: located grams with so many characters on each side, half-open; touching ones merge."""
    each = places.select("doc_id", "n_chars", F.greatest(F.col("start") - reach, F.lit(0)).alias("start"), F.least(F.col("end_") + reach, F.col("n_chars")).alias("end_"))
    before = Window.partitionBy("doc_id").orderBy("start", "end_").rowsBetween(Window.unboundedPreceding, -1)
    upto_here = Window.partitionBy("doc_id").orderBy("start", "end_").rowsBetween(Window.unboundedPreceding, 0)
    reached = F.max("end_").over(before)
    islands = each.withColumn("new", F.when(reached.isNull() | (F.col("start") > reached), 1).otherwise(0)).withColumn("span_no", F.sum("new").over(upto_here))
    return islands.groupBy("doc_id", "span_no", "n_chars").agg(F.min("start").alias("start"), F.max("end_").alias("end_"))


def reach_of(window: int, side: str) -> int:
    return window if side == "each" else window // 2


def removal_spans(docs: DataFrame, hits: DataFrame, n: int = 13, window: int = 200, side: str = "each") -> DataFrame:
    """doc_id, span_no, start, end_, n_chars: merged windows around the hits, half-open, in characters; touching ones merge."""
    return merged(located(docs, hits, n), reach_of(window, side))


def found_spans(docs: DataFrame, bench: DataFrame, cfg: Config = Config(), hits: DataFrame | None = None) -> DataFrame:
    """The spans to remove, written once: hits and spans are small, and every later step asks for them.  hits: those of ``cfg.n`` where they are known."""
    able = docs if cfg.skip_longer_than is None else docs.filter(F.length("text") <= cfg.skip_longer_than)
    if hits is None:
        hits = written(collisions(able, bench, cfg.n), "hits")
    return written(removal_spans(docs, exempt(hits, cfg.max_docs), cfg.n, cfg.window, cfg.side), "spans")


def split_pieces(docs: DataFrame, spans: DataFrame) -> DataFrame:
    """doc_id, piece_no (from 0), start, end_, text of what stands between spans; documents without a span are one piece."""
    by_doc = spans.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("start", "end_"))).alias("cut"))
    starts = F.concat(F.array(F.lit(0)), F.transform("cut", lambda s: s["end_"].cast("int")))
    ends = F.concat(F.transform("cut", lambda s: s["start"].cast("int")), F.array(F.length("text")))
    between = F.filter(F.arrays_zip(starts.alias("start"), ends.alias("end_")), lambda p: p["end_"] > p["start"])
    whole = F.filter(F.array(F.struct(F.lit(0).alias("start"), F.length("text").alias("end_"))), lambda p: p["end_"] > 0)
    # one join and no union of cut and whole documents: Spark 4.1 zips a union's partitions, which adaptive execution may have split on one side alone
    placed = docs.select("doc_id", "text").join(small(by_doc, BROADCAST_DOCS), "doc_id", "left").select("doc_id", "text", F.posexplode(F.when(F.col("cut").isNull(), whole).otherwise(between)).alias("piece_no", "p"))
    return placed.select("doc_id", "piece_no", "p.start", "p.end_", F.col("text").substr(F.col("p.start") + 1, F.col("p.end_") - F.col("p.start")).alias("text"))


def drop_short(pieces: DataFrame, spans: DataFrame, min_chars: int = 200) -> DataFrame:
    """Pieces of cut documents under the least length go; untouched documents stay whatever their length."""
    cut = spans.select("doc_id").distinct().withColumn("cut", F.lit(True))
    return pieces.join(small(cut, BROADCAST_DOCS), "doc_id", "left").filter(F.col("cut").isNull() | (F.length("text") >= min_chars)).drop("cut")


def shattered(pieces: DataFrame, max_pieces: int = 10) -> DataFrame:
    """doc_id, n_pieces of documents in more pieces than allowed."""
    return pieces.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n_pieces")).filter(F.col("n_pieces") > max_pieces)


def decontaminate(docs: DataFrame, bench: DataFrame, cfg: Config = Config(), hits: DataFrame | None = None, spans: DataFrame | None = None) -> DataFrame:
    """doc_id, piece_no, start, end_, text of what training may see.  hits, spans: written collisions of the excised grams, and written spans, where they are known."""
    if cfg.policy == "whole_doc":
        able = docs if cfg.skip_longer_than is None else docs.filter(F.length("text") <= cfg.skip_longer_than)
        hits = exempt(collisions(able, bench, cfg.n), cfg.max_docs)
        clean = docs.join(hits.select("doc_id").distinct(), "doc_id", "left_anti").filter("length(text) > 0")
        return clean.select("doc_id", F.lit(0).alias("piece_no"), F.lit(0).alias("start"), F.length("text").alias("end_"), "text")
    if spans is None:
        spans = found_spans(docs, bench, cfg, hits)
    pieces = split_pieces(docs, spans)
    kept = drop_short(pieces, spans, cfg.min_chars)
    cut = small(spans.select("doc_id").distinct(), BROADCAST_DOCS)
    broken = shattered((pieces if cfg.count == "before" else kept).join(cut, "doc_id", "left_semi"), cfg.max_pieces)
    return kept.join(small(written(broken, "shattered"), BROADCAST_DOCS), "doc_id", "left_anti")


def sweep(docs: DataFrame, bench: DataFrame, grid: Sequence[Config]) -> DataFrame:
    """n, window_, side, max_docs, min_chars, max_pieces, count, n_pieces, n_chars of what training may see under each setting.

    Texts are probed and offsets worked out once for each n.  A document with a
    hit is a document of its own under each setting of spans (its id is a struct
    of the setting's number and the id); all others are the same under every
    setting and counted once.
    """
    if any(cfg.policy != "excise" or cfg.skip_longer_than is not None for cfg in grid):
        raise ValueError("a sweep excises from whole documents")
    cuts = sorted({(cfg.n, cfg.max_docs, cfg.window, cfg.side) for cfg in grid})
    most = {n: max(cfg.max_docs for cfg in grid if cfg.n == n) for n in sorted({cfg.n for cfg in grid})}
    hits = {n: written(exempt(written(collisions(docs, bench, n), "hits"), m), "used") for n, m in most.items()}
    ids = written(reduce(DataFrame.unionByName, [h.select("doc_id") for h in hits.values()]).distinct(), "ids")
    few = small(ids, BROADCAST_IDS)
    touched = written(docs.select("doc_id", "text").join(few, "doc_id", "left_semi"), "touched")
    others = written(docs.select("doc_id", F.length("text").alias("n_chars")).join(few, "doc_id", "left_anti").filter("n_chars > 0").agg(F.count(F.lit(1)).alias("o_pieces"), F.sum("n_chars").alias("o_chars")), "others")

    def under(k: Column) -> Column:
        return F.struct(k.alias("cut"), F.col("doc_id").alias("doc_id")).alias("doc_id")

    found = []
    for n in most:
        places = written(located(touched, hits[n], n), "places")
        for m in sorted({d for at, d, _, _ in cuts if at == n}):
            used = exempt(hits[n], m).select("doc_id", "pos").join(places, ["doc_id", "pos"])
            reaches = F.array(*[F.struct(F.lit(k).alias("k"), F.lit(reach_of(w, side)).alias("reach")) for k, (at, d, w, side) in enumerate(cuts) if (at, d) == (n, m)])
            each = used.withColumn("c", F.explode(reaches)).select(under(F.col("c.k")), "n_chars", "start", "end_", "c.reach")
            found.append(written(merged(each, F.col("reach")), "spans"))
    spans = reduce(DataFrame.unionByName, found)  # of written tables, as all unions here: Spark 4.1 zips partitions of shuffled ones
    own = touched.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(len(cuts) - 1)))).select(under(F.col("k")), "text")
    sums = []
    for cfg in {(cfg.min_chars, cfg.max_pieces, cfg.count): cfg for cfg in grid}.values():
        kept = decontaminate(own, bench, cfg, spans=spans).groupBy(F.col("doc_id.cut").alias("cut")).agg(F.count(F.lit(1)).alias("t_pieces"), F.sum(F.length("text")).alias("t_chars"))
        sums.append(written(kept.select("cut", F.lit(cfg.min_chars).alias("min_chars"), F.lit(cfg.max_pieces).alias("max_pieces"), F.lit(cfg.count).alias("count"), "t_pieces", "t_chars"), "sums"))
    asked = docs.sparkSession.createDataFrame([(cuts.index((cfg.n, cfg.max_docs, cfg.window, cfg.side)), cfg.n, cfg.window, cfg.side, cfg.max_docs, cfg.min_chars, cfg.max_pieces, cfg.count) for cfg in grid], "cut int, n int, window_ int, side string, max_docs int, min_chars int, max_pieces int, count string")
    rows = asked.join(F.broadcast(reduce(DataFrame.unionByName, sums)), ["cut", "min_chars", "max_pieces", "count"], "left").crossJoin(F.broadcast(others))
    pieces = F.coalesce("t_pieces", F.lit(0)) + F.col("o_pieces")
    chars = F.when(pieces > 0, F.coalesce("t_chars", F.lit(0)) + F.coalesce("o_chars", F.lit(0)))
    return rows.select("n", "window_", "side", "max_docs", "min_chars", "max_pieces", "count", pieces.alias("n_pieces"), chars.alias("n_chars"))


def audit(docs: DataFrame, spans: DataFrame, pieces: DataFrame, cfg: Config = Config()) -> DataFrame:
    """By collection: documents, documents cut, characters removed by spans, in short pieces and in shattered documents."""
    cut = spans.groupBy("doc_id").agg(F.sum(F.col("end_") - F.col("start")).alias("span_chars"))
    own = pieces.join(small(cut.select("doc_id"), BROADCAST_DOCS), "doc_id", "left_semi").groupBy("doc_id").agg(F.count(F.lit(1)).alias("n_pieces"), F.sum(F.when(F.length("text") < cfg.min_chars, F.length("text")).otherwise(0)).alias("short_chars"), F.sum(F.length("text")).alias("left_chars"))
    rows = docs.select("doc_id", "corpus").join(cut, "doc_id", "left").join(own, "doc_id", "left")
    broken = F.coalesce(F.col("n_pieces") > cfg.max_pieces, F.lit(False))
    return rows.groupBy("corpus").agg(
        F.count(F.lit(1)).alias("n_docs"),
        F.count("span_chars").alias("n_cut"),
        F.coalesce(F.sum("span_chars"), F.lit(0)).alias("span_chars"),
        F.sum(F.when(broken, 0).otherwise(F.coalesce("short_chars", F.lit(0)))).alias("short_chars"),
        F.sum(F.when(broken, F.col("left_chars")).otherwise(0)).alias("shattered_chars"),
        F.count_if(broken).alias("n_shattered"),
    )
