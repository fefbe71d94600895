"""Set-similarity join of documents on word n-grams with signature trees.

Two documents link when the Jaccard similarity of their shingle sets reaches a
threshold; the result is exact but for hashes: shingles count as equal by 60
bits, sets by the 64 bits that are a document's key.

1. Rows with equal sets are one class.
2. All shingles have one global order: those whose counter in a fixed-size count
   table is far above the mean come last, so passages that many documents share
   do not bring documents together.  Linked sets share a shingle among the first
   ``n - ceil(t n) + 1`` of each, its prefix.  Classes that share a prefix
   shingle are a neighbourhood; many shingles make the same one, which is kept
   once.  Prefixes do nothing else.
3. Over each neighbourhood stands a signature tree.  A leaf holds a document's
   bitmap of shingles and its size; a node holds the OR of its children's
   bitmaps and their range of sizes.  The tree is joined with itself from the
   root: a pair of nodes goes when their sizes rule a link out, when all below
   is one component, or when the common bits bound the overlap under what is
   needed; a pair of leaves also when their parities differ too much.  Every pair that is verified comes from such a traversal.
4. Rounds verify for each component the most similar pair that the trees found,
   while a round still links many; the last round verifies all pairs that are
   left between different components.  A pair that was refused is not verified
   again.

Neighbourhoods over ``GROUP_ROWS`` are dealt to blocks, and every pair of blocks
is a tree join of its own, so no task holds more than two blocks.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpusloom.llm.common import arrow_batches, dropped, released, written

SHINGLE, PERCENT = 4, 85
SLOT_BITS = 17
#: Bytes of text that are hashed together, but for a longer word.
STRETCH = 1 << 18
#: The first round looks at neighbourhoods by so many shingles of a prefix.
EARLY = 4
GROUP_ROWS, FANOUT, FRONTIER = 4096, 8, 1 << 16
#: Groups up to this many rows are tried by sizes and places before they become a neighbourhood.
SMALL_GROUP = 16
#: 64-bit words of a document's bitmap of shingles, which trees combine, and of its parities, by which leaves are compared.
BITMAP_WORDS, PARITY_WORDS = 16, 16
#: Sets of more than so many shingles have longer parities as well, of so many words.
WIDE = ((1024, 64), (4096, 256))
#: A closest round is the last one if it links less than this share of what the one before linked.
STILL_LINKING = 0.05
#: Entries of prefixes in one bucket, and in one flush of a task; rows of neighbourhoods joined at a time.
BUCKET_ENTRIES, FLUSH_ENTRIES, TREE_ROWS = 500_000, 1 << 19, 1 << 15
#: Pairs of a task that wait for the most similar ones to be chosen.
HELD_PAIRS = 1 << 19
SEEN_CLASSES = 200_000
BROADCAST_IDS, BATCH_ROWS = 1_000_000, 256
#: Edges that one task takes, when components are found.
EDGES_A_TASK = 500_000
A, C = np.uint64(0x9E3779B97F4A7C15), np.uint64(0x165667B19E3779F9)
#: One shingle of a prefix on its way to its bucket; n and pos stop at their largest value.
ENTRY = np.dtype([("token", "<u4"), ("key", "<i8"), ("n", "<u2"), ("pos", "<u2")])
MOST = 65535
FOUND = "a long, b long, comp_a long, comp_b long, near double, g_lo long, g_hi long, r int, block int, key long"
FOUND_NAMES = [c.split()[0] for c in FOUND.split(", ")]


def _spread(keys: np.ndarray) -> np.ndarray:
    k = keys ^ (keys >> np.uint64(33))
    k = k * np.uint64(0xFF51AFD7ED558CCD)
    return k ^ (k >> np.uint64(29))


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[0] = 1
    return np.multiply.accumulate(out)


#: A random number for each byte, A-Z like a-z; powers of an odd number and of its inverse, modulo 2^64.
_BYTE = _spread(np.arange(1, 257, dtype=np.uint64) * A)
_BYTE[65:91] = _BYTE[97:123]
_BLANK = np.isin(np.arange(256), [32, 9, 10, 11, 12, 13])
_ODD = 0x9E3779B97F4A7C1B
_UP, _DOWN = _powers(_ODD, STRETCH), _powers(pow(_ODD, -1, 1 << 64), STRETCH)


def word_hashes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hash of every word of all texts, with A-Z lower-cased and ASCII white space between words; and how many each text has.

    A word's hash is a polynomial in its bytes, taken from running sums, so no
    word becomes a Python object.
    """
    wide = np.int64 if pa.types.is_large_string(texts.type) else np.int32
    _, offsets, data = texts.buffers()
    bounds = np.frombuffer(offsets, wide)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    whole = np.frombuffer(data, np.uint8)[bounds[0] : bounds[-1]] if data else np.zeros(0, np.uint8)
    bounds = bounds - bounds[0]
    hashes, places = [], []
    at = 0
    while at < len(whole):
        stop = min(at + STRETCH, len(whole))
        if stop < len(whole):  # back to the last end of a word or a text, or on to the next one
            blanks = np.flatnonzero(_BLANK[whole[at:stop]])
            text_end = bounds[np.searchsorted(bounds, stop, "right") - 1]
            cut = max(at + int(blanks[-1]) + 1 if len(blanks) else 0, int(text_end))
            if cut <= at:
                cut = int(bounds[np.searchsorted(bounds, at, "right")])
                later = np.flatnonzero(_BLANK[whole[stop:cut]])
                cut = stop + int(later[0]) + 1 if len(later) else cut
            stop = cut
        part = whole[at:stop]
        blank = _BLANK[part]
        before, after = np.append(True, blank[:-1]), np.append(blank[1:], True)
        inner = bounds[(bounds > at) & (bounds < stop)] - at
        before[inner] = True
        after[inner - 1] = True
        start, end = np.flatnonzero(~blank & before), np.flatnonzero(~blank & after) + 1
        up, down = (_UP, _DOWN) if len(part) <= STRETCH else (_powers(_ODD, len(part)), _powers(pow(_ODD, -1, 1 << 64), len(part)))
        sums = np.append(np.uint64(0), np.cumsum(_BYTE[part] * up[: len(part)], dtype=np.uint64))
        hashes.append(_spread((sums[end] - sums[start]) * down[start] + (end - start).astype(np.uint64)))
        places.append(start + at)
        at = stop
    if not hashes:
        return np.zeros(0, np.uint64), np.zeros(len(texts), np.int64)
    return np.concatenate(hashes), np.diff(np.searchsorted(np.concatenate(places), bounds))


def shingles(texts: pa.Array, size: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all word shingles of all texts, repeats too, and where each text begins (one more entry for the end).

    Of fewer words than a shingle has, the whole sequence is one.  Null counts as empty.
    """
    w, length = word_hashes(texts)
    first = np.cumsum(length) - length
    count = np.where(length >= size, length - size + 1, length > 0)
    starts = np.concatenate([[0], np.cumsum(count)]).astype(np.int64)
    out = np.zeros(int(starts[-1]), np.uint64)
    for n in range(1, size + 1):  # texts of fewer words than a shingle, by their length; then all others
        own = np.flatnonzero(length == n if n < size else length >= size)
        if not len(own):
            continue
        nth = np.arange(int(count[own].sum())) - np.repeat(np.cumsum(count[own]) - count[own], count[own])
        at, raw = np.repeat(first[own], count[own]) + nth, np.full(len(nth), np.uint64(n))
        for i in range(n):
            raw = (raw ^ w[at + i]) * A
            raw ^= raw >> np.uint64(32)
        out[np.repeat(starts[own], count[own]) + nth] = _spread(raw)
    return out, starts


def ordered_sets(texts: pa.Array, levels: np.ndarray, size: int = SHINGLE) -> list[np.ndarray]:
    """Each text's distinct shingles in the global order: 4 bits of level, 60 bits of hash."""
    values, starts = shingles(texts, size)
    placed = (levels[(values >> np.uint64(64 - SLOT_BITS)).astype(np.int64)].astype(np.uint64) << np.uint64(60)) | (values >> np.uint64(4))
    out = []
    for a, b in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True):
        own = placed[a:b]
        own.sort()
        out.append(own[np.concatenate([[True], own[1:] != own[:-1]])] if b - a > 1 else own)
    return out


def set_digest(own: np.ndarray) -> int:
    """64 bits that stand for a set."""
    return int(np.frombuffer(xxhash.xxh3_64_digest(own.tobytes()), ">i8")[0])


def needed(a: np.ndarray | int, b: np.ndarray | int, percent: int = PERCENT) -> np.ndarray | int:
    """Least overlap of linked sets of sizes a and b."""
    return -(-(percent * (a + b)) // (100 + percent))


def prefix_length(n: int, percent: int = PERCENT) -> int:
    return n - -(-percent * n // 100) + 1 if n else 0


def bitmaps(sets: list[np.ndarray]) -> np.ndarray:
    """A row of 64-bit words for each set: a bitmap with the bits of its shingles, then parities of how many fall on each bit.

    Level bits play no part.
    """
    row = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    whole = (np.concatenate(sets) if sets else np.zeros(0, np.uint64)) << np.uint64(4)
    bits = np.zeros((len(sets), 64 * BITMAP_WORDS), np.uint8)
    bits[row, ((whole * C) >> np.uint64(32)).astype(np.int64) % (64 * BITMAP_WORDS)] = 1
    many = 64 * PARITY_WORDS
    place = row * many + ((whole * A) >> np.uint64(32)).astype(np.int64) % many
    odd = (np.bincount(place, minlength=len(sets) * many) & 1).astype(np.uint8).reshape(len(sets), many)
    return np.concatenate([np.packbits(bits, axis=1), np.packbits(odd, axis=1)], axis=1).view(np.uint64)


def wide_parities(own: np.ndarray) -> bytes | None:
    """Parities of a large set; none of a small one."""
    words = max((w for least, w in WIDE if len(own) > least), default=0)
    if not words:
        return None
    place = ((((own << np.uint64(4)) * A) >> np.uint64(20)) % np.uint64(64 * words)).astype(np.int64)
    return np.packbits((np.bincount(place, minlength=64 * words) & 1).astype(np.uint8)).tobytes()


class WideParities:
    """The longer parities of a table's rows, folded to each length that a comparison may need."""

    def __init__(self, wide: list[bytes | None]) -> None:
        self.width = np.array([len(w) // 8 if w else 0 for w in wide], np.int64)
        self.folded = {}
        for words in sorted({w for _, w in WIDE}):
            rows = np.flatnonzero(self.width >= words)
            folded = np.zeros((len(rows), words), np.uint64)
            for k, row in enumerate(rows.tolist()):
                folded[k] = np.bitwise_xor.reduce(np.frombuffer(wide[row], np.uint64).reshape(-1, words), axis=0)
            self.folded[words] = (rows, folded)

    def differences(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """In how many places those of rows i and j differ, folded to the shorter of the two; 0 where one has none."""
        shorter = np.minimum(self.width[i], self.width[j])
        out = np.zeros(len(i), np.int64)
        for words, (rows, folded) in self.folded.items():
            at = np.flatnonzero(shorter == words)
            for a in range(0, len(at), FRONTIER // 16):
                part = at[a : a + FRONTIER // 16]
                out[part] = ones(folded[np.searchsorted(rows, i[part])] ^ folded[np.searchsorted(rows, j[part])])
        return out


def ones(words: np.ndarray) -> np.ndarray:
    return np.bitwise_count(words).sum(axis=1, dtype=np.int64)


# ------------------------------------------------------------------ passes over the texts


def frequent_slots(docs: DataFrame, size: int = SHINGLE) -> tuple[np.ndarray, float]:
    """For each of 2^17 slots of the shingle hashes, 0 or how far its count is above a bound, in doublings; and the bound.

    The count covers all shingles of all documents.  The table's size does not
    depend on the input; its resolution is a share of all shingles.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(1 << SLOT_BITS, np.int64)
        for batch in batches:
            values, _ = shingles(batch.column(0), size)
            counts += np.bincount((values >> np.uint64(64 - SLOT_BITS)).astype(np.int64), minlength=1 << SLOT_BITS)
        used = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(used, pa.int32()), pa.array(counts[used], pa.int64())], ["slot", "n"])

    rows = docs.select("text").mapInArrow(run, "slot int, n long").groupBy("slot").agg(F.sum("n").alias("n")).toPandas()
    counts = np.zeros(1 << SLOT_BITS)
    counts[rows["slot"].to_numpy(np.int64)] = rows["n"].to_numpy()
    far = max(2 * counts.mean(), counts.mean() + 64, 1.0)
    return np.where(counts > far, np.minimum(np.floor(np.log2(np.maximum(counts / far, 1))) + 1, 15), 0).astype(np.uint8), float(far)


def signatures(docs: DataFrame, levels: np.ndarray, size: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """doc_id, n, key (digest of the set), anchor (its first shingle), prefix (64-bit numbers), bits (bitmap and parities), wide (a large set's parities) of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(levels)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = ordered_sets(batch.column(1), shared.value, size)
            bits = bitmaps(sets)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0),
                    pa.array([len(s) for s in sets], pa.int64()),
                    pa.array([set_digest(s) for s in sets], pa.int64()),
                    pa.array([int(s[0].view(np.int64)) if len(s) else 0 for s in sets], pa.int64()),
                    pa.array([s[: prefix_length(len(s), percent)].tobytes() for s in sets], pa.binary()),
                    pa.array([b.tobytes() for b in bits], pa.binary()),
                    pa.array([wide_parities(s) for s in sets], pa.binary()),
                ],
                ["doc_id", "n", "key", "anchor", "prefix", "bits", "wide"],
            )

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n long, key long, anchor long, prefix binary, bits binary, wide binary")


# ------------------------------------------------------------------ neighbourhoods


def _packed(signed: DataFrame, far: float, buckets: int) -> DataFrame:
    """Prefix shingles by bucket, as packed entries.

    A shingle whose slot may hold more than a block of classes goes by itself,
    in r blocks: token is the shingle and block the number of the block.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        seen: set[int] = set()

        def flush() -> pa.RecordBatch:
            token, key, n, pos = (np.concatenate(x) for x in zip(*held, strict=True))
            r = np.maximum(np.ceil(np.exp2((token >> np.uint64(60)).astype(np.float64)) * far / GROUP_ROWS), 1).astype(np.int64)
            r[token >> np.uint64(60) == 0] = 1
            block = (_spread(key.view(np.uint64)) % r.astype(np.uint64)).astype(np.int64)
            own = np.where(r > 1, token, np.uint64(0))
            bucket = ((token ^ (block.astype(np.uint64) * A)) % np.uint64(buckets)).astype(np.int64)
            by = np.lexsort((block, own, bucket))
            entries = np.empty(len(token), ENTRY)
            entries["token"], entries["key"], entries["n"], entries["pos"] = token >> np.uint64(28) & np.uint64(0xFFFFFFFF), key, np.minimum(n, MOST), np.minimum(pos, MOST)
            entries, bucket, own, block, r = entries[by], bucket[by], own[by], block[by], r[by]
            at = np.flatnonzero(np.concatenate([[True], (bucket[1:] != bucket[:-1]) | (own[1:] != own[:-1]) | (block[1:] != block[:-1])]))
            ends = np.append(at[1:], len(entries))
            blobs = [entries[a:b].tobytes() for a, b in zip(at.tolist(), ends.tolist(), strict=True)]
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array(bucket[at], pa.int64()), pa.array(own[at].view(np.int64)), pa.array(block[at]), pa.array(r[at]), pa.array(blobs, pa.binary())], ["bucket", "token", "block", "r", "entries"])

        waiting = 0
        for batch in batches:
            if len(seen) > SEEN_CLASSES:
                seen.clear()
            keys, sizes, prefixes = (batch.column(c).to_pylist() for c in range(3))
            new = [k for k, key in enumerate(keys) if not (key in seen or seen.add(key))]  # copies within a task go once
            if not new:
                continue
            parts = [np.frombuffer(prefixes[k], np.uint64) for k in new]
            length = np.array([len(p) for p in parts])
            total = int(length.sum())
            held.append((np.concatenate(parts), np.repeat(np.array([keys[k] for k in new], np.int64), length), np.repeat(np.array([sizes[k] for k in new], np.int64), length), np.arange(total) - np.repeat(np.cumsum(length) - length, length)))
            waiting += total
            if waiting >= FLUSH_ENTRIES:
                yield flush()
                waiting = 0
        if held:
            yield flush()

    return signed.filter("n > 0 AND doc_id IS NOT NULL").select("key", "n", "prefix").mapInArrow(run, "bucket long, token long, block long, r long, entries binary")


def _same_runs(*columns: np.ndarray) -> np.ndarray:
    """Where a run of equal values begins."""
    change = np.zeros(len(columns[0]) - 1, np.bool_)
    for c in columns:
        change |= c[1:] != c[:-1]
    return np.flatnonzero(np.concatenate([[True], change]))


def _may_link(rows: np.ndarray, size: np.ndarray, percent: int) -> np.ndarray:
    """Of rows dealt to groups of these sizes, those with a partner that sizes and places allow.

    From the first shingle on that two sets share, neither holds more of their
    overlap than it has shingles left.
    """
    group = np.repeat(np.arange(len(size)), size)
    alive = (size > SMALL_GROUP)[group]
    n, left = rows["n"].astype(np.int64), rows["n"].astype(np.int64) - rows["pos"]
    small = np.flatnonzero(~alive)
    for gap in range(1, SMALL_GROUP):
        x, y = small[: len(small) - gap], small[gap:]
        same = group[x] == group[y]
        x, y = x[same], y[same]
        if not len(x):
            break
        ok = (percent * n[x] <= 100 * n[y]) & (percent * n[y] <= 100 * n[x]) & (np.minimum(left[x], left[y]) >= needed(n[x], n[y], percent))
        ok |= (n[x] == MOST) | (n[y] == MOST)
        alive[x[ok]] = True
        alive[y[ok]] = True
    return alive


def _neighbourhoods(rows: np.ndarray, kind: int) -> pa.RecordBatch | None:
    """Distinct groups of two classes or more, as members and a digest of them; rows come sorted by token."""
    start = _same_runs(rows["token"])
    size = np.diff(np.append(start, len(rows)))
    keep = size > 1
    rows, size = rows[np.repeat(keep, size)], size[keep]
    if not len(rows):
        return None
    start = np.cumsum(size) - size
    mixed = _spread(rows["key"].astype(np.uint64) + C)
    lo, hi = np.bitwise_xor.reduceat(mixed, start), np.add.reduceat(_spread(mixed ^ A), start)
    by = np.lexsort((hi, lo))
    first = np.sort(by[_same_runs(lo[by], hi[by])])
    r = -(-size[first] // GROUP_ROWS)
    named, g_lo, g_hi, blocks, of = [], [], [], [], []
    for k in np.flatnonzero(r > 1).tolist():  # few: more members than a block takes
        members = rows["key"][start[first[k]] : start[first[k]] + size[first[k]]]
        block = (_spread(members.view(np.uint64)) % np.uint64(r[k])).astype(np.int64)
        for b in range(int(r[k])):
            named.append(members[block == b])
            g_lo.append(lo[first[k]])
            g_hi.append(hi[first[k]])
            blocks.append(b)
            of.append(int(r[k]))
    plain = first[r == 1]
    chosen = np.zeros(len(size), np.bool_)
    chosen[plain] = True
    members = np.concatenate([rows["key"][np.repeat(chosen, size)], *named])
    offsets = np.concatenate([[0], np.cumsum(np.concatenate([size[plain], [len(x) for x in named]]))]).astype(np.int32)
    count = len(offsets) - 1
    whole = lambda head, tail: pa.array(np.concatenate([head, np.array(tail, head.dtype)]))
    return pa.RecordBatch.from_arrays(
        [pa.array(np.full(count, kind, np.int32)), whole(lo[plain].view(np.int64), [int(x.view(np.int64)) for x in g_lo]), whole(hi[plain].view(np.int64), [int(x.view(np.int64)) for x in g_hi]), whole(np.ones(len(plain), np.int32), of), whole(np.zeros(len(plain), np.int32), blocks), pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(members))],
        ["kind", "g_lo", "g_hi", "r", "block", "members"],
    )


def neighbourhoods(signed: DataFrame, far: float, percent: int = PERCENT) -> DataFrame:
    """kind (0: by the first shingles of the prefixes, 1: by all), g_lo, g_hi (the group), r, block, members (keys)."""
    total = signed.filter("n > 0").agg(F.sum(F.octet_length("prefix"))).first()[0] or 0
    buckets = max(2 * int(signed.sparkSession.conf.get("spark.sql.shuffle.partitions")), total // 8 // BUCKET_ENTRIES + 1)
    dealt = _packed(signed, far, buckets).repartition(max(int(signed.sparkSession.conf.get("spark.sql.shuffle.partitions")), buckets // 2), "bucket").sortWithinPartitions("bucket", "token", "block")

    def whole_bucket(own: tuple[int, int, int, int], blobs: list[bytes]) -> Iterator[pa.RecordBatch]:
        rows = np.frombuffer(b"".join(blobs), ENTRY)
        _, token, block, r = own
        if r > 1:  # a block of one frequent shingle
            for kind, part in ((0, rows[rows["pos"] < EARLY]), (1, rows)):
                members = np.unique(part["key"])
                if len(members):
                    yield pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in ((kind, pa.int32()), (token, pa.int64()), (r, pa.int64()), (r, pa.int32()), (block, pa.int32()), (members.tolist(), pa.list_(pa.int64())))], ["kind", "g_lo", "g_hi", "r", "block", "members"])
            return
        rows = rows[np.lexsort((rows["key"], rows["token"]))]
        rows = rows[_same_runs(rows["token"], rows["key"])]
        start = _same_runs(rows["token"])
        size = np.diff(np.append(start, len(rows)))
        rows, size = rows[np.repeat(size > 1, size)], size[size > 1]
        if len(rows):
            rows = rows[_may_link(rows, size, percent)]
        for kind, part in ((0, rows[rows["pos"] < EARLY]), (1, rows)):
            made = _neighbourhoods(part, kind) if len(part) else None
            if made is not None:
                yield made

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, blobs = None, []
        for batch in batches:
            *names, entries = (batch.column(c).to_pylist() for c in range(5))
            for name, blob in zip(zip(*names, strict=True), entries, strict=True):
                if name != own and blobs:
                    yield from whole_bucket(own, blobs)
                    blobs = []
                own = name
                blobs.append(blob)
        if blobs:
            yield from whole_bucket(own, blobs)

    found = dealt.mapInArrow(run, "kind int, g_lo long, g_hi long, r int, block int, members array<long>")
    return found.dropDuplicates(["kind", "g_lo", "g_hi", "r", "block"])


# ------------------------------------------------------------------ the tree join


def forest_pairs(start: np.ndarray, n: np.ndarray, comp: np.ndarray, anchor: np.ndarray, block: np.ndarray, cross: np.ndarray, bits: np.ndarray, percent: int = PERCENT) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs of places that may link, some at a time: same group, different components.

    start: where each group's rows begin; n: sizes of the sets; anchor: a value
    that similar sets mostly share; bits: 64-bit words of the bitmaps, a row a
    document, and then of the parities; cross: groups of which only pairs of
    different blocks count.

    Each shingle in which two sets differ turns one parity, so sets whose
    parities differ in more places than linked sets do in shingles are no pair.
    """
    size = np.diff(np.append(start, len(n)))
    by = np.lexsort((n, anchor, comp, np.repeat(np.arange(len(start)), size)))
    n, comp, block, apart = n[by], comp[by], block[by], np.repeat(cross, size)[by]
    bits, odd = bits[by, :BITMAP_WORDS], bits[by, BITMAP_WORDS:]
    level = {"lo": n, "hi": n, "slack": n - ones(bits), "c0": comp, "c1": comp, "bits": bits}
    levels, roots = [level], []
    while True:
        open_ = size > 1
        roots.append(start[~open_])
        if not open_.any():
            break
        at_rows = np.flatnonzero(np.repeat(open_, size))
        own = size[open_]
        first = np.cumsum(own) - own
        nodes = -(-own // FANOUT)
        at = np.repeat(first, nodes) + FANOUT * (np.arange(int(nodes.sum())) - np.repeat(np.cumsum(nodes) - nodes, nodes))
        up = {k: f.reduceat(level[k][at_rows], at, axis=0) for k, f in (("lo", np.minimum), ("hi", np.maximum), ("slack", np.maximum), ("c0", np.minimum), ("c1", np.maximum), ("bits", np.bitwise_or))}
        up["child"] = at_rows[at]
        up["children"] = np.minimum(FANOUT, np.repeat(first + own, nodes) - at)
        start, size, level = np.cumsum(nodes) - nodes, nodes, up
        levels.append(up)

    def alive(level: dict, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Pairs of nodes below which there may be a link: a shared shingle is a common bit, or one more of those that fell on a bit together."""
        lo_i, lo_j, hi_i, hi_j = level["lo"][i], level["lo"][j], level["hi"][i], level["hi"][j]
        ok = (percent * lo_i <= 100 * hi_j) & (percent * lo_j <= 100 * hi_i)
        ok &= ~((level["c0"][i] == level["c1"][i]) & (level["c0"][j] == level["c1"][j]) & (level["c0"][i] == level["c0"][j]))
        at = np.flatnonzero(ok)
        i, j = i[at], j[at]
        common = ones(level["bits"][i] & level["bits"][j])
        ok[at] = common + np.minimum(level["slack"][i], level["slack"][j]) >= needed(lo_i[at], lo_j[at], percent)
        return ok

    todo = [(depth, own, own) for depth, own in enumerate(roots) if depth and len(own)]
    step = np.arange(FANOUT)
    while todo:
        depth, i, j = todo.pop()
        if depth == 0:
            keep = (comp[i] != comp[j]) & (~apart[i] | (block[i] != block[j]))
            i, j = i[keep], j[keep]
            keep = ones(odd[i] ^ odd[j]) <= n[i] + n[j] - 2 * needed(n[i], n[j], percent)
            if keep.any():
                yield by[i[keep]], by[j[keep]]
            continue
        if len(i) > FRONTIER // FANOUT**2:
            half = len(i) // 2
            todo += [(depth, i[:half], j[:half]), (depth, i[half:], j[half:])]
            continue
        level = levels[depth]
        there = (step < level["children"][i][:, None])[:, :, None] & (step < level["children"][j][:, None])[:, None, :]
        child_i = np.broadcast_to((level["child"][i][:, None] + step)[:, :, None], there.shape)[there]
        child_j = np.broadcast_to((level["child"][j][:, None] + step)[:, None, :], there.shape)[there]
        once = (child_i <= child_j) if depth > 1 else (child_i < child_j)
        child_i, child_j = child_i[once], child_j[once]
        keep = alive(levels[depth - 1], child_i, child_j)
        if keep.any():
            todo.append((depth - 1, child_i[keep], child_j[keep]))


def _whole_groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Tables of whole groups; rows come sorted by the first four columns."""
    kept: list[pa.RecordBatch] = []
    rows = 0
    for batch in batches:
        kept.append(batch)
        rows += batch.num_rows
        if rows < TREE_ROWS:
            continue
        table = pa.Table.from_batches(kept).combine_chunks()
        cut = int(_same_runs(*(table.column(c).to_numpy() for c in range(4)))[-1])
        if cut:
            yield table.slice(0, cut)
        kept, rows = table.slice(cut).to_batches(), table.num_rows - cut
    if rows:
        yield pa.Table.from_batches(kept)


def _closest(ends: np.ndarray, group: np.ndarray, near: np.ndarray) -> np.ndarray:
    """Places in the pair list of the most similar pair of each component (ends: of the left, then the right sides) in each group."""
    pair = np.concatenate([np.arange(len(near))] * 2)
    by = np.lexsort((pair, -near[pair], ends, group[pair]))
    return np.unique(pair[by[_same_runs(ends[by], group[pair][by])]])


def tree_pairs(active: DataFrame, closest: bool, percent: int = PERCENT) -> DataFrame:
    """a < b, comp_a, comp_b, near of the pairs that the trees leave; ``closest``: for each component in a group only its most similar one.

    With ``closest`` further rows, whose a is null, name the members (g_lo,
    g_hi, r, block, key) of which the trees left any pair: the others need not
    be seen again, as components only grow.

    active: g_lo, g_hi, i, j (blocks), r, block, key, comp, n, anchor, bits, wide.
    """
    n_parts = int(active.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in _whole_groups(batches):
            lo, hi, bi, bj, r, block, key, comp, n, anchor = (table.column(c).to_numpy() for c in range(10))
            bits = np.frombuffer(b"".join(table.column(10).to_pylist()), np.uint64).reshape(-1, BITMAP_WORDS + PARITY_WORDS)
            wide = WideParities(table.column(11).to_pylist())
            start = _same_runs(lo, hi, bi, bj)
            left = np.zeros(len(n), np.bool_)

            def out(x: np.ndarray, y: np.ndarray, near: np.ndarray) -> Iterator[pa.RecordBatch]:
                swap = key[x] > key[y]  # noqa: B023
                x, y = np.where(swap, y, x), np.where(swap, x, y)
                for at in range(0, len(x), 1 << 16):
                    p, q = x[at : at + (1 << 16)], y[at : at + (1 << 16)]
                    none = [pa.nulls(len(p), t) for t in (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64())]
                    yield pa.RecordBatch.from_arrays([*(pa.array(v) for v in (key[p], key[q], comp[p], comp[q], near[at : at + (1 << 16)])), *none], FOUND_NAMES)  # noqa: B023

            def best(held: list[tuple[np.ndarray, ...]]) -> tuple[np.ndarray, ...]:
                x, y, near = (np.concatenate(v) for v in zip(*held, strict=True))
                own = _closest(np.concatenate([comp[x], comp[y]]), np.searchsorted(start, x, "right"), near)  # noqa: B023
                return x[own], y[own], near[own]

            def once(held: list[tuple[np.ndarray, ...]]) -> Iterator[pa.RecordBatch]:
                x, y, near = (np.concatenate(v) for v in zip(*held, strict=True))
                low, high = np.minimum(key[x], key[y]), np.maximum(key[x], key[y])  # noqa: B023
                by = np.lexsort((high, low))
                own = by[_same_runs(low[by], high[by])]
                return out(x[own], y[own], near[own])

            held: list[tuple[np.ndarray, ...]] = []
            for x, y in forest_pairs(start, n, comp, anchor, block, bi[start] != bj[start], bits, percent):
                far = wide.differences(x, y)
                some = far <= n[x] + n[y] - 2 * needed(n[x], n[y], percent)
                x, y = x[some], y[some]
                if not len(x):
                    continue
                near = 1 - ones(bits[x, BITMAP_WORDS:] ^ bits[y, BITMAP_WORDS:]) / (n[x] + n[y])
                left[x] = left[y] = True
                held.append((x, y, near))
                if sum(len(v[0]) for v in held) > HELD_PAIRS:
                    if not closest:  # groups of like members make the same pairs
                        yield from once(held)
                    held = [best(held)] if closest else []
            if held and not closest:
                yield from once(held)
            elif held:
                yield from out(*best(held))
                at = np.flatnonzero(left)
                none = [pa.nulls(len(at), t) for t in (pa.int64(),) * 4 + (pa.float64(),)]
                yield pa.RecordBatch.from_arrays([*none, *(pa.array(v[at]) for v in (lo, hi, r, block, key))], FOUND_NAMES)

    by = ["g_lo", "g_hi", "i", "j"]
    dealt = active.select(*by, "r", "block", "key", "comp", "n", "anchor", "bits", "wide").repartition(n_parts, *by).sortWithinPartitions(*by)
    return dealt.mapInArrow(run, FOUND)


def members(groups: DataFrame) -> DataFrame:
    """g_lo, g_hi, r, block, key: a row for each member of each neighbourhood."""
    return groups.select("g_lo", "g_hi", "r", "block", F.explode("members").alias("key"))


def still_open(rows: DataFrame, labels: DataFrame) -> DataFrame:
    """Members with their component, of the neighbourhoods that hold more than one."""
    named = rows.join(labels, "key", "left").withColumn("comp", F.coalesce("comp", "key"))
    several = named.groupBy("g_lo", "g_hi").agg(F.min("comp").alias("low"), F.max("comp").alias("high")).filter("low != high").select("g_lo", "g_hi")
    return named.join(several, ["g_lo", "g_hi"], "left_semi")


def candidates(rows: DataFrame, facts: DataFrame, refused: DataFrame | None, closest: bool, percent: int = PERCENT) -> tuple[DataFrame, DataFrame]:
    """Pairs (a, b) of keys to verify, and with ``closest`` the members that later rounds need.

    ``closest``: the most similar pair of each component.  rows: members with
    their component.
    """
    own = facts.drop("short").join(rows.select("key").distinct(), "key", "left_semi")
    blocked = rows.join(own, "key").withColumn("other", F.explode(F.sequence(F.lit(0), F.col("r") - 1)))
    found = tree_pairs(blocked.withColumns({"i": F.least("block", "other"), "j": F.greatest("block", "other")}), closest, percent)
    if closest:  # read twice
        found = written(found.hint("rebalance"), "found")
    pairs = found.filter("a IS NOT NULL")
    if refused is not None:
        pairs = pairs.join(refused, ["a", "b"], "left_anti")
    if closest:
        best = pairs.select(F.explode(F.array("comp_a", "comp_b")).alias("comp"), F.struct("near", "a", "b").alias("pair")).groupBy("comp").agg(F.max("pair").alias("pair"))
        pairs = best.select("pair.a", "pair.b")
    return written(possible(pairs.select("a", "b").distinct(), facts, percent), "pairs"), found


def left_members(found: DataFrame) -> DataFrame:
    return found.filter("a IS NULL").select("g_lo", "g_hi", "r", "block", "key").distinct()


# ------------------------------------------------------------------ verification and components


def with_short(heads: DataFrame) -> DataFrame:
    """key, n, anchor, bits, wide, short: the prefix as 32-bit hashes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            short = [(np.frombuffer(p, np.uint64) >> np.uint64(16)).astype("<u4").tobytes() for p in batch.column(5).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(short, pa.binary())], ["key", "n", "anchor", "bits", "wide", "short"])

    return heads.select("key", "n", "anchor", "bits", "wide", "prefix").mapInArrow(run, "key long, n long, anchor long, bits binary, wide binary, short binary")


def possible(pairs: DataFrame, facts: DataFrame, percent: int = PERCENT) -> DataFrame:
    """Of the pairs (a, b), those that the prefixes leave.

    What two sets share beyond their prefixes is at most what one of them holds
    beyond its prefix.  Prefixes go as 32-bit hashes, which can only count too
    much; whole texts are fetched for the pairs left here alone.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, m = batch.column(2).to_numpy(), batch.column(4).to_numpy()
            ok = (percent * n <= 100 * m) & (percent * m <= 100 * n)
            for k in np.flatnonzero(ok).tolist():
                p, q = (np.frombuffer(batch.column(c)[k].as_py(), np.uint32) for c in (3, 5))
                common = len(p) + len(q) - len(np.union1d(p, q))  # repeated hashes within one of them count as common
                ok[k] = common + max(n[k] - len(p), m[k] - len(q)) >= needed(int(n[k]), int(m[k]), percent)
            mask = pa.array(ok, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(mask), batch.column(1).filter(mask)], ["a", "b"])

    side = lambda s: facts.select(F.col("key").alias(s), F.col("n").alias(f"n_{s}"), F.col("short").alias(f"short_{s}"))
    both = pairs.join(side("a"), "a").join(side("b"), "b")
    return both.select("a", "b", "n_a", "short_a", "n_b", "short_b").mapInArrow(run, "a long, b long")


def verified(docs: DataFrame, classes: DataFrame, pairs: DataFrame, levels: np.ndarray, size: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """a, b, common, total, linked of the pairs of keys, from the whole texts of the classes' first documents."""
    shared = docs.sparkSession.sparkContext.broadcast(levels)
    keys = pairs.select(F.col("a").alias("key")).union(pairs.select("b")).distinct()
    wanted = classes.join(keys, "key", "left_semi").select(F.col("rep").alias("doc_id"), "key")
    few = wanted.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS
    texts = docs.select("doc_id", "text").join(F.broadcast(wanted) if few else wanted, "doc_id").select("key", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b = (batch.column(c).to_pylist() for c in (0, 1))
            left, right = (ordered_sets(batch.column(c), shared.value, size) for c in (2, 3))
            out = []
            for own, p, q in zip(zip(a, b, strict=True), left, right, strict=True):
                if own == (set_digest(p), set_digest(q)):  # an id that stands for several texts brings others too
                    total = len(np.union1d(p, q))
                    out.append((*own, len(p) + len(q) - total, total, 100 * (len(p) + len(q) - total) >= percent * total))
            columns = list(zip(*out, strict=True)) if out else [()] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.bool_() if k == 4 else pa.int64()) for k, c in enumerate(columns)], ["a", "b", "common", "total", "linked"])

    both = pairs.join(texts.toDF("a", "text_a"), "a").join(texts.toDF("b", "text_b"), "b").select("a", "b", "text_a", "text_b")
    return written(both.mapInArrow(run, "a long, b long, common long, total long, linked boolean"), "verified")


def components(edges: DataFrame, known: DataFrame | None = None) -> DataFrame:
    """key and comp (least key reachable) of every key with an edge; ``known``: labels of some of the edges.

    Each round gives a key the least label among its neighbours and then that
    label's own label; rounds end when no label changes.
    """
    edges = edges.select("a", "b")
    parts = edges.count() // EDGES_A_TASK + 1
    both = written(edges.union(edges.select("b", "a")).toDF("a", "b").distinct().coalesce(parts), "edges")
    first = both.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("comp")).withColumnRenamed("a", "key")
    if known is not None:
        first = first.join(known.withColumnRenamed("comp", "was"), "key", "left").select("key", F.least("comp", F.coalesce("was", "comp")).alias("comp"))
    labels = written(first.coalesce(parts), "labels")
    while True:
        near = both.join(labels.select(F.col("key").alias("b"), F.col("comp").alias("other")), "b").groupBy("a").agg(F.min("other").alias("other"))
        lower = labels.join(near.withColumnRenamed("a", "key"), "key").select("key", F.col("comp").alias("was"), F.least("comp", "other").alias("low"))
        jump = labels.select(F.col("key").alias("low"), F.col("comp").alias("far"))
        new = written(lower.join(jump, "low", "left").select("key", "was", F.least("low", F.coalesce("far", "low")).alias("comp")).coalesce(parts), "labels")
        moved = new.filter("was != comp").limit(1).count()
        dropped(labels)
        labels = new.select("key", "comp")
        if not moved:
            dropped(both)
            return labels


# ------------------------------------------------------------------ the join


class _Prepared:
    """What one pass over the texts leaves: signatures, classes of equal sets, neighbourhoods, facts of their members."""

    def __init__(self, docs: DataFrame, size: int, percent: int) -> None:
        self.docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
        self.levels, far = frequent_slots(self.docs, size)
        self.signed = written(signatures(self.docs, self.levels, size, percent), "signatures")
        own = self.signed.filter("n > 0 AND doc_id IS NOT NULL")
        self.classes = written(own.groupBy("key").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies")), "classes")
        self.groups = written(neighbourhoods(self.signed, far, percent), "neighbourhoods")
        released(docs.sparkSession)
        met = self.classes.join(self.groups.select(F.explode("members").alias("key")).distinct(), "key", "left_semi").select("key", F.col("rep").alias("doc_id"))
        few = met.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS
        heads = own.join(F.broadcast(met) if few else met, ["key", "doc_id"], "left_semi")
        if heads.count() > met.count():  # repeated rows
            heads = heads.dropDuplicates(["key"])
        self.facts = written(with_short(heads), "set_facts")
        released(docs.sparkSession)

    def drop(self) -> None:
        for table in (self.groups, self.facts):
            dropped(table)


def link_pairs(docs: DataFrame, size: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """Every link between different sets: doc_a, doc_b (least ids of the two classes, doc_a < doc_b), copies_a, copies_b, similarity.

    Links inside a class need no row: they are all of its copies.  A large group
    of near copies has as many links as pairs, and all of them come out.
    """
    with arrow_batches(docs.sparkSession, BATCH_ROWS):
        made = _Prepared(docs, size, percent)
        rows = members(made.groups.filter("kind = 1")).withColumn("comp", F.col("key"))
        found = verified(made.docs, made.classes, candidates(rows, made.facts, None, False, percent)[0], made.levels, size, percent).filter("linked")
        made.drop()
    side = lambda s: made.classes.select(F.col("key").alias(s), F.col("rep").alias(f"rep_{s}"), F.col("copies").alias(f"copies_{s}"))
    both = found.join(side("a"), "a").join(side("b"), "b").withColumn("turn", F.col("rep_a") > F.col("rep_b"))
    pick = lambda x, y: F.when(F.col("turn"), F.col(y)).otherwise(F.col(x))
    return both.select(pick("rep_a", "rep_b").alias("doc_a"), pick("rep_b", "rep_a").alias("doc_b"), pick("copies_a", "copies_b").alias("copies_a"), pick("copies_b", "copies_a").alias("copies_b"), (F.col("common") / F.col("total")).alias("similarity"))


def link_components(docs: DataFrame, size: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """One row for each input row: doc_id, n_shingles, component_id.

    A null or blank text has no shingle and no link; its component is its own
    id.  Rows without an id take no part: their component is null.  Rows of one
    id are one document to the links.  Other columns of the input are ignored.
    """
    spark = docs.sparkSession
    with arrow_batches(spark, BATCH_ROWS):  # a row can hold the texts of two very long documents
        made = _Prepared(docs, size, percent)
        own = made.signed.filter("n > 0 AND doc_id IS NOT NULL").select("doc_id", "key")
        several = own.groupBy("doc_id").agg(F.min("key").alias("a"), F.max("key").alias("high")).filter("a != high").select("doc_id", "a")
        links = written(own.join(several, "doc_id").filter("a != key").select("a", F.col("key").alias("b")).distinct(), "links")
        refused, labels = None, None
        rows = members(made.groups.filter("kind = 0")).withColumn("comp", F.col("key"))
        turn, closest, linked_before = 0, True, 0
        while True:  # early neighbourhoods; all of them by closest pairs, while that links many; whatever is left
            if turn:
                rows = written(still_open(members(made.groups.filter("kind = 1")) if turn == 1 else left_members(found), labels), "open_neighbourhoods")
                if turn > 1:
                    dropped(found)
            pairs, found = candidates(rows, made.facts, refused, closest, percent)
            checked = verified(made.docs, made.classes, pairs, made.levels, size, percent)
            dropped(pairs)
            if turn:
                dropped(rows)
            new, bad = checked.filter("linked").select("a", "b"), checked.filter("NOT linked").select("a", "b")
            links, refused = links.union(new), bad if refused is None else refused.union(bad)
            linked = new.count()
            if linked or labels is None:
                labels = components(links, labels)
            released(spark)
            if not closest:
                break
            turn, closest, linked_before = turn + 1, turn == 0 or (linked > 0 and linked >= STILL_LINKING * linked_before), linked
        made.drop()

    named = made.classes.join(labels, "key", "left").withColumn("comp", F.coalesce("comp", "key"))
    least = named.groupBy("comp").agg(F.min("rep").alias("component_id"))
    whole = named.join(least, "comp").select("key", "component_id")
    out = made.signed.select("doc_id", F.col("n").alias("n_shingles"), "key").join(whole, "key", "left")
    alone = (F.col("n_shingles") == 0) | F.col("doc_id").isNull()
    return out.select("doc_id", "n_shingles", F.when(alone, F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"))
