"""Best-fit packing of token pieces into fixed-length sequences.

Bounded-space online best fit: pieces arrive one by one; a fixed number of bins
is open, filed by free space, and one integer holds a bit for every free space
that some open bin has.  The tightest bin that still takes the piece is found
with a shift and a lowest-set-bit; when a new bin would be one too many, the
fullest open bin closes first.

Documents are tokenized where they are read and only piece headers are
shuffled.  Each shuffle partition packs its own pieces, in an order that
depends on the data alone, so a task that runs again gives the same rows.  The
pieces of bins that are still open at a partition's end are not placed yet:
they go on to a round of fewer partitions, and so on to a last one, so how many
sequences there are hardly depends on the number of partitions.
"""

from __future__ import annotations

import base64
import json
import re
import sys
import zlib
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpusloom.llm.common import for_python

PIECES = "piece int, start long, length long, ids_crc32 long"
PLACED = "sequence_id long, offset long"
SEQUENCE_LENGTH, END_ID, OPEN_BINS = 1024, 2, 512
#: Partitions whose open bins one partition of the next round takes.
FAN_IN = 32


class OpenBins:
    """Open bins keyed by free space, at most ``limit`` of them."""

    def __init__(self, capacity: int, limit: int) -> None:
        self.capacity, self.limit = capacity, limit
        self.bits = 0
        self.by_space: list[list[int]] = [[] for _ in range(capacity + 1)]
        self.open = self.opened = 0

    def _take(self, space: int) -> int:
        own = self.by_space[space]
        bin_id = own.pop()
        if not own:
            self.bits ^= 1 << space
        return bin_id

    def open_ids(self) -> list[int]:
        return [b for own in self.by_space for b in own]

    def place(self, length: int) -> tuple[int, int]:
        """Bin and offset of a piece of 1 to capacity tokens."""
        fits = self.bits >> length
        if fits:
            space = length + (fits & -fits).bit_length() - 1
            bin_id = self._take(space)
        else:
            if length < self.capacity and self.open == self.limit:
                self._take((self.bits & -self.bits).bit_length() - 1)
                self.open -= 1
            space, bin_id = self.capacity, self.opened
            self.opened += 1
            self.open += 1
        left = space - length
        if left:
            self.by_space[left].append(bin_id)
            self.bits |= 1 << left
        else:
            self.open -= 1
        return bin_id, self.capacity - space


#: Splits like the vocabulary's own pattern wherever no two white-space characters stand together; without a look-ahead it runs on a plain automaton.
SINGLE_SPACED = r"'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+"


@lru_cache(maxsize=2)
def _encoder(tokenizer: str, ranks: str | None):
    """Token ids of a text, as the tokenizer file gives them.

    With a rank file of the same vocabulary the faster byte-pair library does
    the work; texts that hold a special token's string go to the tokenizer
    itself, which alone treats them as that file says.
    """
    from tokenizers import Tokenizer

    exact: list[Tokenizer] = []

    def plain(text: str) -> list[int]:
        if not exact:
            exact.append(Tokenizer.from_file(tokenizer))
        return exact[0].encode(text, add_special_tokens=False).ids

    if ranks is None:
        return plain
    from corpusloom import _tokenizer_assets
    import tiktoken

    with open(ranks, "rb") as lines:
        table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    with open(tokenizer, "rb") as f:
        special = [t["content"] for t in json.load(f)["added_tokens"]]
    whole = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=table, special_tokens={}).encode_ordinary
    single = tiktoken.Encoding("single", pat_str=SINGLE_SPACED, mergeable_ranks=table, special_tokens={}).encode_ordinary
    double = re.compile(r"\s\s").search

    def encode(text: str) -> list[int]:
        if any(s in text for s in special):
            return plain(text)
        return whole(text) if double(text) else single(text)

    return encode


def default_tokenizer() -> tuple[str, str]:
    from corpusloom import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("byte_bpe_50k.tiktoken")


def cut(n: int, most: int) -> list[tuple[int, int]]:
    """Start and length of the pieces of n tokens; the first takes the remainder."""
    first = n % most or most
    return [(0, first), *((s, most) for s in range(first, n, most))]


def token_pieces(docs: DataFrame, tokenizer: str | None = None, ranks: str | None = None, most: int = SEQUENCE_LENGTH, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """Pieces of every document: doc_id, piece, start, length, ids_crc32 and, if asked for, ids.

    A null or empty text is the end id alone.  Rows with the same id, or null
    ids, are documents of their own.
    """
    if tokenizer is None:
        tokenizer, ranks = default_tokenizer()
    for_python(docs.sparkSession)
    key_type = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = _encoder(tokenizer, ranks)
        for batch in batches:
            at, rows = [], []
            ids_out = []
            for i, text in enumerate(batch.column(1).to_pylist()):
                ids = encode(text or "")
                ids.append(end_id)
                packed = array("I", ids)
                if sys.byteorder == "big":
                    packed.byteswap()
                whole = memoryview(packed).cast("B")
                for k, (start, length) in enumerate(cut(len(ids), most)):
                    at.append(i)
                    rows.append((k, start, length, zlib.crc32(whole[4 * start : 4 * (start + length)])))
                    if with_ids:
                        ids_out.append(ids[start : start + length])
            k, start, length, crc = zip(*rows) if rows else ((),) * 4
            arrays = [batch.column(0).take(pa.array(at, pa.int32())), pa.array(k, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())]
            names = ["doc_id", "piece", "start", "length", "ids_crc32"]
            if with_ids:
                arrays.append(pa.array(ids_out, pa.list_(pa.int32())))
                names.append("ids")
            yield pa.RecordBatch.from_arrays(arrays, names)

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {key_type}, {PIECES}" + ", ids array<int>" * with_ids)


def _packed_round(dealt: DataFrame, capacity: int, open_bins: int, level: int, last: bool) -> DataFrame:
    """Each partition's rows with sequence_id and offset; both null where the bin is still open at its end, but for the last round."""
    at = dealt.columns.index("length")
    names = dealt.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bins = OpenBins(capacity, open_bins)
        base = (level << 56) + (TaskContext.get().partitionId() << 36)
        waiting: pa.Table | None = None
        own_bin = own_offset = np.zeros(0, np.int64)

        def out(rows: pa.Table, chosen: np.ndarray, placed: bool) -> Iterator[pa.RecordBatch]:
            part = rows.take(pa.array(np.flatnonzero(chosen)))
            bin_ids = pa.array(base + own_bin[chosen]) if placed else pa.nulls(part.num_rows, pa.int64())
            offsets = pa.array(own_offset[chosen]) if placed else pa.nulls(part.num_rows, pa.int64())
            yield from part.append_column("sequence_id", bin_ids).append_column("offset", offsets).combine_chunks().to_batches()

        for batch in batches:
            lengths = batch.column(at).to_pylist()
            if any(x is None or not 0 < x <= capacity for x in lengths):
                raise ValueError(f"piece lengths must be 1 to {capacity}")
            placed = np.array([bins.place(x) for x in lengths], np.int64).reshape(-1, 2)
            own_bin, own_offset = np.append(own_bin, placed[:, 0]), np.append(own_offset, placed[:, 1])
            now = pa.Table.from_batches([batch])
            rows = now if waiting is None else pa.concat_tables([waiting, now])
            is_open = np.isin(own_bin, bins.open_ids())  # rows of open bins wait; there are few bins
            yield from out(rows, ~is_open, True)
            waiting = rows.take(pa.array(np.flatnonzero(is_open))).combine_chunks()
            own_bin, own_offset = own_bin[is_open], own_offset[is_open]
        if waiting is not None and waiting.num_rows:
            yield from out(waiting, np.ones(waiting.num_rows, np.bool_), last)

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in dealt.schema)
    return dealt.mapInArrow(run, f"{schema}, {PLACED}").select(*names, "sequence_id", "offset")


def pack(pieces: DataFrame, capacity: int = SEQUENCE_LENGTH, open_bins: int = OPEN_BINS, partitions: int | None = None) -> DataFrame:
    """Give every row of ``length`` 1 to capacity a sequence_id and an offset.

    Lengths outside that range raise an error.  An empty table gives an empty
    one.  Every round takes its pieces in the order of a hash, so long and short
    ones mix.  A round is packed once for its own rows and once for the next
    round, from the same exchange, so nothing is written on the way.  Repeated rows are equal, so their order does not matter.  Columns of
    the input named sequence_id and offset are replaced.
    """
    spark = pieces.sparkSession
    for_python(spark)
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    pieces = pieces.drop("sequence_id", "offset")
    keys = [c for c in ("doc_id", "piece", "start", "length", "ids_crc32") if c in pieces.columns]
    rows, level, placed = pieces, 0, []
    while True:
        dealt = rows.withColumn("__order", F.xxhash64(*keys)).repartition(n, "__order", *keys[:2]).sortWithinPartitions("__order", *keys).drop("__order")
        done = _packed_round(dealt, capacity, open_bins, level, n == 1)
        if n == 1:
            placed.append(done)
            break
        placed.append(done.filter("sequence_id IS NOT NULL"))
        rows, level, n = done.filter("sequence_id IS NULL").drop("sequence_id", "offset"), level + 1, -(-n // FAN_IN)
    out = placed[0]
    for more in placed[1:]:
        out = out.unionByName(more)
    return out


def pack_documents(docs: DataFrame, **options) -> DataFrame:
    """Tokenize, cut and pack: one row a piece with its sequence and offset."""
    own = {k: options.pop(k) for k in ("open_bins", "partitions") if k in options}
    return pack(token_pieces(docs, **options), options.get("most", SEQUENCE_LENGTH), **own)
