"""Document fingerprints: invertible Bloom lookup sketches of paragraph digests.

A text is cut into paragraphs (long ones at the next sentence end); each
paragraph's 64-bit digest goes into one cell of each of three rows of eight
cells, and a cell keeps the number, the xor of the digests and the xor of their
checks.  The sketches of two versions subtract cell by cell: what both have
cancels.  A cell that holds one digest alone gives it away; taking it out of
its other cells uncovers more, until nothing is left.  The recovered digests
are the paragraphs in which the versions differ.

If a sketch is too small for the difference, the retry is larger: digests are
dealt to shards by their check, and each shard has a sketch of its own; a shard
that still fails is dealt to four smaller ones with other cells, and so on.
Work is linear in the number of paragraphs but for dealing them out, which
takes their number times the square root of the number of shards.

All of it is SQL expressions: nothing leaves the JVM.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from corpusloom.llm.common import written

#: A paragraph, or a stretch of it: 200 characters and on to the end of the sentence, 400 at most.
PARAGRAPH = r"[^\n]{1,200}[^\n.!?]{0,200}[.!?]*"
ROWS, WIDTH = 3, 8
#: Taking out digests again and again; a sketch of 24 cells that can be emptied is empty after fewer rounds.
ROUNDS = 12
#: Retries, and digests of both versions a shard holds in the first of them.
RETRIES, A_SHARD = 5, 8
#: Ids of one bucket when the following id is looked for: 2 to this power.
BUCKET_BITS = 10


def _let(name: str, value: str, body: str) -> str:
    """SQL: ``body`` with ``name`` standing for value, which is computed once."""
    return f"element_at(transform(array({value}), {name} -> {body}), 1)"


def digests(text: str) -> str:
    """SQL: distinct 64-bit digests of a text's paragraphs.  Null and empty texts have none."""
    pattern = PARAGRAPH.replace("\n", "\\n")
    return f"array_distinct(transform(regexp_extract_all(coalesce({text}, ''), '{pattern}', 0), p -> xxhash64(p)))"


def checked(digests: str) -> str:
    """SQL: (k, h) of digests, each with its 32-bit check."""
    return f"transform({digests}, d -> named_struct('k', d, 'h', hash(d)))"


#: SQL: whether digest x goes into cell c; three of its bits are the cell's place in its row.
_GOES = f"(shiftrightunsigned(x.k, c.bit) & {WIDTH - 1}) = c.place"


def _cells(level: int) -> str:
    """SQL: the empty cells of one level; ``bit`` is the first of the three bits that place a digest in the cell's row."""
    return "array(" + ", ".join(f"named_struct('bit', {9 * level + 3 * row + 1}, 'place', {place}L, 'n', 0, 'k', 0L, 'h', 0)" for row in range(ROWS) for place in range(WIDTH)) + ")"


def _changed(cell: str, n: str, k: str, h: str) -> str:
    return f"named_struct('bit', {cell}.bit, 'place', {cell}.place, 'n', {n}, 'k', {k}, 'h', {h})"


def sketch(keys: str, level: int = 0) -> str:
    """SQL: 24 cells of the digests."""
    added = _changed("s", "s.n + 1", "s.k ^ x.k", "s.h ^ x.h")
    return f"transform({_cells(level)}, c -> aggregate(filter({keys}, x -> {_GOES}), c, (s, x) -> {added}))"


def subtract(a: str, b: str) -> str:
    """SQL: the cells of two sketches of one level, one less the other."""
    return f"zip_with({a}, {b}, (u, v) -> {_changed('u', 'u.n - v.n', 'u.k ^ v.k', 'u.h ^ v.h')})"


def peel(cells: str) -> str:
    """SQL: the digests in which two versions differ, as (k, n); null if the difference is too large for the sketch.

    n is 1 if the first version has the digest, -1 if the second has.
    """
    alone = "array_distinct(transform(filter(w, c -> abs(c.n) = 1 AND hash(c.k) = c.h), c -> named_struct('k', c.k, 'n', c.n)))"
    state = lambda found: f"named_struct('cells', w, 'alone', {alone}, 'found', {found})"
    taken_out = _changed("r", "r.n - x.n", "r.k ^ x.k", "r.h ^ hash(x.k)")
    rest = f"transform(s.cells, c -> aggregate(filter(s.alone, x -> {_GOES}), c, (r, x) -> {taken_out}))"
    further = _let("w", rest, state("concat(s.found, s.alone)"))
    start = _let("w", cells, state("cast(array() AS array<struct<k: bigint, n: int>>)"))
    empty = "forall(s.cells, c -> c.n = 0 AND c.k = 0 AND c.h = 0)"
    return f"aggregate(sequence(1, {ROUNDS}), {start}, (s, i) -> CASE WHEN size(s.alone) = 0 THEN s ELSE {further} END, s -> CASE WHEN {empty} THEN s.found END)"


def _settled(every: str) -> str:
    """SQL: differences of all shards together; null if one of them cannot be told."""
    return _let("e", every, "CASE WHEN exists(e, x -> x IS NULL) THEN NULL ELSE flatten(e) END")


def _part(both: str, chosen: str) -> str:
    """SQL: of two versions' digests, those of which ``chosen`` holds for x."""
    return f"named_struct('a', filter({both}.a, x -> {chosen}), 'b', filter({both}.b, x -> {chosen}))"


def _shard(both: str, level: int) -> str:
    """SQL: differences within one shard (a, b); a shard whose sketch was too small is dealt to four smaller ones."""
    found = peel(subtract(sketch(f"{both}.a", level), sketch(f"{both}.b", level)))
    if level == RETRIES:
        return found
    inner = f"g{level + 1}"
    own = _part(both, f"(shiftrightunsigned(x.k, {53 + 2 * level}) & 3) = q{level}")
    return f"coalesce({found}, {_settled(f'transform(sequence(0, 3), q{level} -> {_let(inner, own, _shard(inner, level + 1))})')})"


def _sharded(a: str, b: str) -> str:
    """SQL: the first retry, with as many shards as the digests need, dealt out in two steps."""
    fine = f"cast(ceil(greatest(1, ceil((size({a}) + size({b})) / {A_SHARD})) / m) AS int)"
    coarse = f"cast(ceil(sqrt(greatest(1, ceil((size({a}) + size({b})) / {A_SHARD})))) AS int)"
    spread = "(x.h & 1073741823)"
    shards = f"transform(sequence(0, {fine} - 1), f -> {_let('g1', _part('g0', f'({spread} div m) % {fine} = f'), _shard('g1', 1))})"
    whole = _part(f"named_struct('a', {a}, 'b', {b})", f"{spread} % m = o")
    return _let("m", coarse, _settled(f"flatten(transform(sequence(0, m - 1), o -> {_let('g0', whole, shards)}))"))


def differences(a: str, b: str, sketch_a: str | None = None, sketch_b: str | None = None) -> str:
    """SQL: (k, n) of the digests that only one of two versions has.

    Retries beyond the last are as good as impossible; then the digest lists
    are compared, so the result is always exact.
    """
    first = peel(subtract(sketch_a or sketch(a), sketch_b or sketch(b)))
    only = lambda x, y, n: f"transform(array_except({x}, {y}), d -> named_struct('k', d.k, 'n', {n}))"
    return f"coalesce({first}, {_sharded(a, b)}, concat({only(a, b, '1')}, {only(b, a, '-1')}))"


def likeness(a: Column, b: Column, differing: Column) -> Column:
    """Jaccard similarity of the digest sets, from their sizes and the number of differences; 1 for two empty ones."""
    both = F.size(a) + F.size(b)
    return F.when(both == 0, 1.0).otherwise((both - differing) / (both + differing).cast("double"))


def as_text(keys: str, cells: str) -> str:
    """SQL: a sketch as hexadecimal digits, the number of digests, then count (8 digits), digests and check of each cell."""
    part = "concat(lpad(hex(c.n), 8, '0'), lpad(hex(c.k), 16, '0'), right(lpad(hex(cast(c.h AS bigint)), 16, '0'), 8))"
    return f"lower(concat(lpad(hex(size({keys})), 8, '0'), array_join(transform({cells}, c -> {part}), '')))"


def following_ids(ids: DataFrame) -> DataFrame:
    """doc_id and next_id, the next greater id; the first after the last.

    ids: distinct non-null doc_id.  Ids are bucketed by their upper bits; the
    last of a bucket is followed by the first of the next bucket, found in the
    same way among the buckets' first ids.  No window sees more than 1024 rows.
    """
    ends = ids.agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).first()
    if ends["low"] is None:
        return ids.select("doc_id", F.col("doc_id").alias("next_id"))

    def follow(rows: DataFrame, bits: int) -> DataFrame:
        """rows: at (distinct long), value.  Adds next: the value at the next greater ``at``, null after the last."""
        last = (ends["high"] >> bits) - (ends["low"] >> bits) < 1 << BUCKET_BITS
        own = rows.withColumn("bucket", F.lit(0).cast("long") if last else F.shiftright("at", BUCKET_BITS))
        inside = own.withColumn("next", F.lead("value").over(Window.partitionBy("bucket").orderBy("at")))
        if last:
            return inside.drop("bucket")
        firsts = own.groupBy("bucket").agg(F.min_by("value", "at").alias("value"))
        after = follow(firsts.withColumnRenamed("bucket", "at"), bits + BUCKET_BITS).select(F.col("at").alias("bucket"), F.col("next").alias("after"))
        return inside.join(after, "bucket", "left").withColumn("next", F.coalesce("next", "after")).drop("bucket", "after")

    pairs = follow(ids.select(F.col("doc_id").alias("at"), F.col("doc_id").alias("value")), 0)
    return pairs.select(F.col("at").alias("doc_id"), F.coalesce("next", F.lit(ends["low"])).alias("next_id"))


def edited_and_next(docs: DataFrame) -> DataFrame:
    """Fingerprints of every text, of its edited text, and their likeness to each other and to the next document's.

    The edited text has its last quarter (floor(n / 4) characters) replaced by
    the first as many of the next document by id, the first after the last.
    Null texts are empty.  Rows of one id all get the edit from the following
    id, of whose texts the least counts; rows without an id are followed by an
    empty text.  Repeated rows stay.
    """
    own = docs.select("doc_id", "text")
    lengths = own.filter("doc_id IS NOT NULL").select("doc_id", F.coalesce(F.length("text"), F.lit(0)).alias("n"))
    by_id = written(lengths.groupBy("doc_id").agg(F.max("n").alias("n"), F.count(F.lit(1)).alias("rows")), "text_lengths")
    pairs = following_ids(by_id.select("doc_id"))
    asked = pairs.join(by_id, "doc_id").select(F.col("next_id").alias("doc_id"), F.col("doc_id").alias("prev_id"), F.floor(F.col("n") / 4).cast("int").alias("quarter"))
    # Text and digests are shuffled once by id; the two uses below share that exchange.  Sketches are made after it.
    read = own.filter("doc_id IS NOT NULL").withColumn("k", F.expr(digests("text")))
    given = read.join(asked, "doc_id").select(F.col("prev_id").alias("doc_id"), F.struct(F.expr("substring(coalesce(text, ''), 1, quarter)").alias("head"), F.col("k")).alias("next"))
    if by_id.filter("rows > 1").limit(1).count():
        given = given.groupBy("doc_id").agg(F.min("next").alias("next"))
    alone = own.filter("doc_id IS NULL").withColumn("k", F.expr(digests("text"))).withColumn("next", F.lit(None).cast("struct<head:string,k:array<bigint>>"))
    met = read.join(given, "doc_id").unionByName(alone)
    met = met.fillna("", ["text"]).withColumn("keys", F.expr(checked("k"))).withColumn("cells", F.expr(sketch("keys")))
    n = F.length("text")
    cut = F.floor(n / 4).cast("int")
    edited = F.concat(F.substring("text", F.lit(1), n - cut), F.coalesce(F.substring(F.col("next.head"), F.lit(1), cut), F.lit("")))
    out = met.withColumns({"edited": edited, "next_keys": F.expr(checked("coalesce(next.k, cast(array() AS array<bigint>))"))})
    out = out.withColumn("edited_keys", F.expr(checked(digests("edited"))))
    out = out.withColumns({"edited_cells": F.expr(sketch("edited_keys")), "next_cells": F.expr(sketch("next_keys"))})
    out = out.withColumns({"changed": F.expr(f"size({differences('keys', 'edited_keys', 'cells', 'edited_cells')})"), "other": F.expr(f"size({differences('keys', 'next_keys', 'cells', 'next_cells')})")})
    return out.select(
        "doc_id",
        n.cast("long").alias("n_chars"),
        F.sha2("edited", 256).alias("edited_sha256"),
        F.expr(as_text("keys", "cells")).alias("fingerprint"),
        F.expr(as_text("edited_keys", "edited_cells")).alias("edited_fingerprint"),
        likeness(F.col("keys"), F.col("edited_keys"), F.col("changed")).alias("near_edited"),
        likeness(F.col("keys"), F.col("next_keys"), F.col("other")).alias("near_next"),
        F.size("keys").alias("n_paragraphs"),
        F.col("changed").alias("n_changed"),
    )
