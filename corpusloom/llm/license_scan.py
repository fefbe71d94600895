"""License scans by diagonal voting.

All rolling word k-grams of a document are joined to the k-grams of license
templates.  A match at word ``p`` of the document and word ``t`` of a template
votes for the diagonal ``p - t``.  Votes are collected by (document, template,
diagonal), and neighbouring diagonals (a word added or dropped) are merged.  The
k-gram texts are part of the join condition, so a vote is never a hash
collision: it says that k words of the document are k words of the template.

A merged diagonal is then verified on those words.  Read along the document,
its votes make chains in which the template's words go forward; a vote that
goes back begins the next chain.  A chain is a span if its words are enough of
the template's, each counted once, in little more than the template's length.

Phrases marked exact must stand word for word: one diagonal with every vote.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from corpusloom.llm.common import ascii_lower

WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: Words of a gram; spans are verified on words, so longer grams would only miss changed lines.
K = 2
#: Diagonals apart that still make one span; share of a template's words a span must hold; words a span may have for each of the template's.
SLACK, COVER, STRETCH = 2, 0.75, 1.5
#: k-grams of all templates that may be broadcast; the query's templates have under a hundred.
BROADCAST_GRAMS = 1_000_000


@dataclass(frozen=True)
class Template:
    label: str
    text: str
    exact: bool = False

    def words(self) -> list[str]:
        return self.text.split()


BASE = [Template("cc-by", "cc by", True), Template("gpl", "general public license", True), Template("reserved", "all rights reserved", True)]
#: The lines and paragraphs by which these licenses are named or granted, as words.
OTHERS = [
    Template("mit", "released under the mit license"),
    Template("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction"),
    Template("apache-2.0", "licensed under the apache license version 2 0"),
    Template("apache-2.0", "you may not use this file except in compliance with the license you may obtain a copy of the license at"),
    Template("gpl-3.0", "licensed under the gnu general public license version 3"),
    Template("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation"),
    Template("cc-by-nc", "licensed under cc by nc 4 0"),
    Template("cc-by-sa", "creative commons attribution sharealike"),
    Template("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    Template("mpl-2.0", "subject to the terms of the mozilla public license v 2 0"),
]


def words_of(text: Column) -> Column:
    """Words of the text with A-Z lower-cased."""
    return F.regexp_extract_all(ascii_lower(F.coalesce(text, F.lit(""))), F.lit(WORD), 0)


def template_grams(docs: DataFrame, templates: list[Template], k: int = K) -> DataFrame:
    """template, at, gram of every template."""
    rows = []
    for i, t in enumerate(templates):
        words = t.words()
        if len(words) < k:
            raise ValueError(f"a template has {k} words at least: {t.text!r}")
        rows += [(i, j, " ".join(words[j : j + k])) for j in range(len(words) - k + 1)]
    table = docs.sparkSession.createDataFrame(rows, "template int, at int, gram string")
    return F.broadcast(table) if len(rows) <= BROADCAST_GRAMS else table


def votes(docs: DataFrame, templates: list[Template], k: int = K) -> DataFrame:
    """doc_id, text_hash, n_words, template, diagonal, copies, at (places in the template, each once).

    Every row of the input also adds one row without a template, so documents
    without a match are there and repeated rows can be told.
    """
    base = docs.select("doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("text_hash"), words_of(F.col("text")).alias("__w"))
    n = F.size("__w")
    parts = [F.slice("__w", F.lit(i + 1), F.greatest(n - (k - 1), F.lit(0))) for i in range(k)]
    grams = parts[0]
    for more in parts[1:]:
        grams = F.zip_with(grams, more, lambda a, b: F.concat(a, F.lit(" "), b))
    rolled = base.select("doc_id", "text_hash", n.cast("long").alias("n_words"), F.posexplode(F.concat(F.array(F.lit(None).cast("string")), grams)).alias("p", "__gram")).withColumn("p", F.col("p") - 1)
    own = template_grams(docs, templates, k).withColumn("__th", F.xxhash64("gram"))
    met = rolled.withColumn("__h", F.xxhash64("__gram")).join(own, (F.col("__h") == F.col("__th")) & (F.col("__gram") == F.col("gram")), "left").filter("template IS NOT NULL OR p = -1")
    return met.groupBy("doc_id", "text_hash", "n_words", "template", (F.col("p") - F.col("at")).alias("diagonal")).agg(F.count_if(F.col("p") == -1).alias("copies"), F.collect_set("at").alias("at"))


#: Reads the votes (p, at) of a merged diagonal in order and closes a chain whenever the template goes back.  covered: words of the template in the chain.
CHAINS = """
    aggregate(
        array_sort(flatten(collect_list(transform(at, t -> named_struct('p', diagonal + t, 'at', t))))),
        named_struct('done', cast(array() AS array<struct<start:int,end:int,covered:int>>), 'start', 0, 'p', -1, 'at', -1, 'covered', 0),
        (s, v) -> CASE
            WHEN v.p = s.p THEN s
            WHEN v.at > s.at AND s.at >= 0 THEN named_struct('done', s.done, 'start', s.start, 'p', v.p, 'at', v.at, 'covered', s.covered + least(k, v.at - s.at))
            ELSE named_struct('done', if(s.at < 0, s.done, concat(s.done, array(named_struct('start', s.start, 'end', s.p + k, 'covered', s.covered)))), 'start', v.p, 'p', v.p, 'at', v.at, 'covered', k) END,
        s -> concat(s.done, array(named_struct('start', s.start, 'end', s.p + k, 'covered', s.covered))))
"""


def scan(docs: DataFrame, exact: list[Template] = BASE, others: list[Template] = OTHERS, k: int = K, slack: int = SLACK, cover: float = COVER, stretch: float = STRETCH) -> DataFrame:
    """One row a span: doc_id, text_hash, n_words, copies, template, label, exact, start, length, coverage.

    A document without spans has one row whose template, start and coverage are
    null; null and empty texts have no word and so no span.  ``copies`` is how
    often the row (id and text) stands in the input; rows without an id are told
    apart by their text.  Other columns of the input are ignored.
    """
    templates = [*exact, *others]
    facts = [(i, t.label, i < len(exact), len(t.words()), k) for i, t in enumerate(templates)]
    sizes = docs.sparkSession.createDataFrame(facts, "template int, label string, exact boolean, size int, k int")
    key = ["doc_id", "text_hash", "n_words"]
    counted = votes(docs, templates, k).withColumn("copies", F.max("copies").over(Window.partitionBy(*key)))
    named = counted.join(F.broadcast(sizes) if len(facts) <= BROADCAST_GRAMS else sizes, "template", "left")
    along = Window.partitionBy(*key, "template").orderBy("diagonal")
    gap = F.col("diagonal") - F.lag("diagonal").over(along)
    islands = named.withColumn("__new", F.when(F.col("exact") | gap.isNull() | (gap > slack), 1).otherwise(0)).withColumn("__island", F.sum("__new").over(along))
    merged = islands.groupBy(*key, "copies", "template", "label", "exact", "size", "k", "__island").agg(F.expr(CHAINS).alias("__chains"))
    chains = merged.select(*key, "copies", "template", "label", "exact", "size", F.explode("__chains").alias("__c"))
    coverage, length = F.col("__c.covered") / F.col("size"), F.col("__c.end") - F.col("__c.start")
    holds = F.when(F.col("template").isNull(), True).when(F.col("exact"), F.col("__c.covered") == F.col("size")).otherwise((coverage >= cover) & (length <= stretch * F.col("size")))
    there = lambda c: F.when(F.col("template").isNotNull(), c)
    return chains.filter(holds).select(*key, "copies", "template", "label", "exact", there(F.col("__c.start").cast("long")).alias("start"), there(length).alias("length"), there(coverage).alias("coverage"))


def summarise(spans: DataFrame) -> DataFrame:
    """One row for each input row: doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score.

    The score is the best coverage of a template by a span, and 0 for a document
    without spans, as null and empty texts are.
    """
    base = F.col("exact")
    joined = lambda c: F.array_join(F.array_sort(F.collect_set(c)), ",")
    out = spans.groupBy("doc_id", "text_hash", "n_words").agg(
        F.max("copies").cast("int").alias("copies"),
        F.count_if(base).alias("n_base"),
        F.min(F.when(base, F.col("start"))).alias("first_word"),
        F.max(F.when(base, F.col("start"))).alias("last_word"),
        joined(F.when(base, F.col("label"))).alias("base_labels"),
        joined(F.col("label")).alias("labels"),
        F.coalesce(F.max("coverage"), F.lit(0.0)).alias("score"),
    )
    repeated = out.withColumn("__i", F.explode(F.sequence(F.lit(1), F.col("copies"))))
    return repeated.select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score")
