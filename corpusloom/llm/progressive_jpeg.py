"""Media columns: progressive JPEG, written and read with numpy.

``decode`` reads any 8-bit Huffman-coded progressive file with one or three
components: scans by spectral selection and successive approximation are
accumulated into coefficient arrays, the inverse transform runs on all blocks
of a component at once, chroma is upsampled, and the result is a
full-resolution RGB tensor.

``encode_payload`` stores bytes losslessly: each byte is one quantised
coefficient.  Its upper seven bits are the sign and magnitude of a category-7
value (every byte's magnitude lies in 64..127, so each coefficient of a first
scan is exactly one byte of the file), and its lowest bit comes in a
refinement scan.  Blocks fill the luma plane, then both chroma planes at half
resolution, so one minimum coded unit of 16 x 16 pixels holds 384 bytes.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from corpusloom.llm.common import for_python

BLOCK = 64
UNITS_A_ROW = 4095
NEXT_MARKER = re.compile(rb"\xff[^\x00\xd0-\xd7\xff]")
RESTART = re.compile(rb"\xff[\xd0-\xd7]")


@lru_cache(maxsize=1)
def zigzag() -> np.ndarray:
    """Natural (row-major) position of each coefficient in scan order: along anti-diagonals, turning at each."""
    cells = [(r, c) for r in range(8) for c in range(8)]
    cells.sort(key=lambda x: (x[0] + x[1], x[0] if (x[0] + x[1]) % 2 else x[1]))
    return np.array([8 * r + c for r, c in cells])


@lru_cache(maxsize=1)
def inverse_transform() -> np.ndarray:
    """64 x 64: coefficients in scan order to samples in row-major order."""
    k = np.arange(8)
    basis = np.where(k == 0, np.sqrt(0.5), 1.0)[:, None] * np.cos((2 * k[None, :] + 1) * k[:, None] * np.pi / 16) / 2
    full = np.einsum("ux,vy->uvxy", basis, basis).reshape(64, 64)
    return full[zigzag()].astype(np.float32)


# ---------------------------------------------------------------- writing


def _segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body


def _huffman_segment(kind: int, slot: int, by_length: dict[int, list[int]]) -> bytes:
    counts = bytes(len(by_length.get(n, ())) for n in range(1, 17))
    return _segment(0xC4, bytes([kind << 4 | slot]) + counts + bytes(s for n in range(1, 17) for s in by_length.get(n, ())))


def _scan_header(components: list[tuple[int, int]], low: int, high: int, before: int, after: int) -> bytes:
    return _segment(0xDA, bytes([len(components), *(x for c, slot in components for x in (c, slot)), low, high, before << 4 | after]))


def _stuffed(bits: np.ndarray) -> bytes:
    """Bits as entropy-coded bytes: padded with ones, 0xFF followed by a zero byte."""
    pad = -len(bits) % 8
    return np.packbits(np.concatenate([bits, np.ones(pad, np.uint8)]) if pad else bits).tobytes().replace(b"\xff", b"\xff\x00")


def _end_of_band_bits(run: int) -> np.ndarray:
    """Symbol and extra bits of a run of blocks without new coefficients, under the table of 4-bit codes."""
    n = run.bit_length() - 1
    text = format(n, "04b") + (format(run - (1 << n), f"0{n}b") if n else "")
    return np.frombuffer(text.encode(), np.uint8) - 48


#: One symbol each: a category-7 difference, and a category-7 coefficient after a run of none.  Then all runs of ended bands.
_TABLES = _huffman_segment(0, 0, {1: [7]}) + _huffman_segment(1, 0, {1: [7]}) + _huffman_segment(1, 1, {4: [n << 4 for n in range(15)]})


@lru_cache(maxsize=512)
def _head(width: int, height: int, length: int) -> bytes:
    frame = struct.pack(">BHHB", 8, height, width, 3) + bytes([1, 0x22, 0, 2, 0x11, 0, 3, 0x11, 0])
    return b"\xff\xd8" + _segment(0xFE, b"payload=%d" % length) + _segment(0xDB, b"\x00" + b"\x01" * 64) + _segment(0xC2, frame) + _TABLES


def encode_payload(payload: bytes) -> bytes:
    """A progressive JPEG whose coefficients hold the payload, a positive multiple of 64 bytes."""
    if not payload or len(payload) % BLOCK:
        raise ValueError("a payload is a positive multiple of 64 bytes")
    n = len(payload) // BLOCK
    units = -(-n // 6)
    rows = -(-units // UNITS_A_ROW)
    across = -(-units // rows)
    units = rows * across
    values = np.zeros((6 * units, BLOCK), np.uint8)
    values[:n] = np.frombuffer(payload, np.uint8).reshape(-1, BLOCK)
    first, last = values >> 1, values & 1
    planes = [slice(0, 4 * units), slice(4 * units, 5 * units), slice(5 * units, 6 * units)]
    out = [_head(16 * across, 16 * rows, len(payload)), _segment(0xDD, struct.pack(">H", 1))]
    for c, plane in enumerate(planes, 1):  # every block restarts the prediction, so its difference is its value
        blocks = first[plane, 0]
        coded = np.empty((len(blocks), 3), np.uint8)
        coded[:, 0], coded[:, 1], coded[:, 2] = blocks, 0xFF, 0xD0 + np.arange(len(blocks)) % 8
        out += [_scan_header([(c, 0)], 0, 0, 0, 1), coded.tobytes()[:-2]]
    out.append(_segment(0xDD, b"\x00\x00"))
    luma = last[planes[0], 0].reshape(rows, 2, across, 2).transpose(0, 2, 1, 3).reshape(units, 4)
    out += [_scan_header([(1, 0), (2, 0), (3, 0)], 0, 0, 1, 0), _stuffed(np.concatenate([luma, last[planes[1], :1], last[planes[2], :1]], axis=1).reshape(-1))]
    for c, low, high in ((1, 1, 5), (2, 1, 63), (3, 1, 63), (1, 6, 63)):
        out += [_scan_header([(c, 0)], low, high, 0, 1), first[planes[c - 1], low : high + 1].tobytes()]
    for c, plane in enumerate(planes, 1):
        bits = last[plane, 1:]
        parts = []
        for start in range(0, len(bits), 32767):
            own = bits[start : start + 32767]
            parts += [_end_of_band_bits(len(own)), own.reshape(-1)]
        out += [_scan_header([(c, 1)], 1, 63, 1, 0), _stuffed(np.concatenate(parts))]
    out.append(b"\xff\xd9")
    return b"".join(out)


# ---------------------------------------------------------------- reading


@dataclass
class Table:
    """Symbols by (length, code)."""

    codes: dict[tuple[int, int], int]

    @staticmethod
    @lru_cache(maxsize=64)
    def read(counts: bytes, symbols: bytes) -> Table:
        codes, code, at = {}, 0, 0
        for length, many in enumerate(counts, 1):
            for _ in range(many):
                codes[length, code] = symbols[at]
                code, at = code + 1, at + 1
            code <<= 1
        return Table(codes)

    def only(self) -> int | None:
        """The symbol, where there is one alone and its code is a single bit."""
        return self.codes.get((1, 0)) if len(self.codes) == 1 else None


class Bits:
    """The bits of one entropy-coded segment, stuffing removed; past the end come ones."""

    def __init__(self, coded: bytes) -> None:
        self.all = np.unpackbits(np.frombuffer(coded.replace(b"\xff\x00", b"\xff"), np.uint8))
        self.at = 0

    def bit(self) -> int:
        self.at += 1
        return int(self.all[self.at - 1]) if self.at <= len(self.all) else 1

    def number(self, n: int) -> int:
        value = 0
        for _ in range(n):
            value = value << 1 | self.bit()
        return value

    def many(self, n: int) -> np.ndarray:
        if self.at + n > len(self.all):
            raise ValueError("a scan ends too early")
        self.at += n
        return self.all[self.at - n : self.at]

    def symbol(self, table: Table) -> int:
        code = 0
        for length in range(1, 17):
            code = code << 1 | self.bit()
            if (s := table.codes.get((length, code))) is not None:
                return s
        raise ValueError("no such Huffman code")


def _extend(value: np.ndarray | int, size: int) -> np.ndarray | int:
    """Signed value of magnitude bits."""
    return value - ((value < (1 << (size - 1))) * ((1 << size) - 1)) if size else 0 * value


@dataclass
class Component:
    key: int
    h: int
    v: int
    quant: int
    across: int = 0  #: blocks a row and rows of blocks, padded to whole units
    down: int = 0
    own_across: int = 0  #: those that a scan of this component alone codes
    own_down: int = 0
    coef: np.ndarray = field(default_factory=lambda: np.zeros((0, 64), np.int32))  #: blocks x coefficients in scan order

    def alone(self) -> np.ndarray | slice:
        """Blocks of a scan of this component alone, in its order."""
        if (self.across, self.down) == (self.own_across, self.own_down):
            return slice(0, self.across * self.down)
        return (np.arange(self.own_down)[:, None] * self.across + np.arange(self.own_across)[None, :]).reshape(-1)


@dataclass
class Image:
    width: int
    height: int
    components: list[Component]
    quant: dict[int, np.ndarray]
    comment: bytes


def _dc_first(parts: list[bytes], chosen: list[Component], which: np.ndarray, blocks: np.ndarray, tables: list[Table], every: int, al: int) -> None:
    """which, blocks: component (place in chosen) and block of each coded block; every: coded blocks between restarts."""
    if every == 1 and len(chosen) == 1 and (s := tables[0].only()):
        joined = b"".join(parts)
        if len(joined) != len(blocks):
            joined = b"".join(p.replace(b"\xff\x00", b"\xff") for p in parts)
        whole = np.frombuffer(joined, np.uint8).reshape(len(blocks), -1)
        if s == 7:
            values = whole[:, 0].astype(np.int32)
        else:
            values = np.unpackbits(whole, axis=1)[:, 1 : 1 + s].astype(np.int32) @ (1 << np.arange(s - 1, -1, -1))
        chosen[0].coef[blocks, 0] = _extend(values, s) << al
        return
    for k, part in enumerate(parts):
        bits, last = Bits(part), [0] * len(chosen)
        own = slice(k * every, (k + 1) * every)
        for c, block in zip(which[own].tolist(), blocks[own].tolist(), strict=True):
            size = bits.symbol(tables[c])
            last[c] += int(_extend(bits.number(size), size))
            chosen[c].coef[block, 0] = last[c] << al


def _dc_refine(parts: list[bytes], chosen: list[Component], which: np.ndarray, blocks: np.ndarray, every: int, al: int) -> None:
    got = np.concatenate([Bits(p).many(len(blocks[k * every : (k + 1) * every])) for k, p in enumerate(parts)])
    for c, comp in enumerate(chosen):
        own = which == c
        comp.coef[blocks[own], 0] |= got[own].astype(np.int32) << al


@lru_cache(maxsize=128)
def _interleaved(across: int, down: int, factors: tuple[tuple[int, int, int], ...]) -> tuple[np.ndarray, np.ndarray]:
    """Component and block of each coded block of a scan of several components; factors: h, v and blocks a row of each."""
    y, x = np.divmod(np.arange(across * down), across)
    which, blocks = [], []
    for c, (h, v, row) in enumerate(factors):
        for j in range(v):
            for i in range(h):
                which.append(np.full(across * down, c))
                blocks.append((y * v + j) * row + x * h + i)
    return np.stack(which, axis=1).reshape(-1), np.stack(blocks, axis=1).reshape(-1)


def _ac_first(bits: Bits, coded: bytes, coef: np.ndarray, table: Table, al: int) -> None:
    """coef: the blocks and the band of this segment, changed in place."""
    only = table.only()
    if only is not None and 0 < only < 16:  # every coefficient is there, all of one size
        s = only
        if s == 7:
            values = np.frombuffer(coded, np.uint8, count=coef.size).astype(np.int32)
        else:
            values = bits.many(coef.size * (1 + s)).reshape(-1, 1 + s)[:, 1:].astype(np.int32) @ (1 << np.arange(s - 1, -1, -1))
        coef[:] = (_extend(values, s) << al).reshape(coef.shape)
        return
    run, last = 0, coef.shape[1]
    for block in coef:
        if run:
            run -= 1
            continue
        k = 0
        while k < last:
            symbol = bits.symbol(table)
            skip, size = symbol >> 4, symbol & 15
            if size:
                k += skip
                block[k] = int(_extend(bits.number(size), size)) << al
                k += 1
            elif skip == 15:
                k += 16
            else:
                run = (1 << skip) + bits.number(skip) - 1
                break


def _corrected(block: np.ndarray, bits: np.ndarray, step: int) -> None:
    """Give the nonzero coefficients, in order, their correction bits; the magnitude grows."""
    there = block != 0
    old = block[there]
    block[there] = old + np.sign(old) * bits.astype(np.int32) * step


def _ac_refine(bits: Bits, coef: np.ndarray, table: Table, al: int) -> None:
    step, at, last = 1 << al, 0, coef.shape[1]
    while at < len(coef):
        block, k, run = coef[at], 0, 0
        while k < last:
            symbol = bits.symbol(table)
            skip, size = symbol >> 4, symbol & 15
            if not size and skip < 15:
                run = (1 << skip) + bits.number(skip)
                break
            new = 0
            if size:
                new = step if bits.bit() else -step
            while k < last:
                if block[k]:
                    if bits.bit():
                        block[k] += step if block[k] > 0 else -step
                elif skip == 0:
                    if new:
                        block[k] = new
                    k += 1
                    break
                else:
                    skip -= 1
                k += 1
        if not run:
            at += 1
            continue
        if k:  # the rest of the block in which the run began
            rest = block[k:]
            _corrected(rest, bits.many(int(np.count_nonzero(rest))), step)
            at, run = at + 1, run - 1
        many = coef[at : at + run]
        if len(many):
            _corrected(many, bits.many(int(np.count_nonzero(many))), step)
        at += len(many)


def read_coefficients(data: bytes) -> Image:
    """Accumulate all scans of a progressive file."""
    if data[:2] != b"\xff\xd8":
        raise ValueError("not a JPEG file")
    at, restart, image = 2, 0, None
    quant: dict[int, np.ndarray] = {}
    tables: dict[tuple[int, int], Table] = {}
    comment = b""
    while True:
        found = NEXT_MARKER.search(data, at)
        if not found:
            raise ValueError("the file ends without an end marker")
        marker = data[found.start() + 1]
        if marker == 0xD9:
            break
        (size,) = struct.unpack_from(">H", data, found.end())
        body, at = data[found.end() + 2 : found.end() + size], found.end() + size
        if marker == 0xDB:
            while body:
                wide, slot = body[0] >> 4, body[0] & 15
                quant[slot] = np.frombuffer(body[1 : 1 + 64 * (1 + wide)], ">u2" if wide else np.uint8).astype(np.int32)
                body = body[1 + 64 * (1 + wide) :]
        elif marker == 0xC4:
            while body:
                many = sum(body[1:17])
                tables[body[0] >> 4, body[0] & 15] = Table.read(body[1:17], body[17 : 17 + many])
                body = body[17 + many :]
        elif marker == 0xDD:
            (restart,) = struct.unpack(">H", body)
        elif marker == 0xFE:
            comment = body
        elif marker == 0xC2:
            precision, height, width, n = struct.unpack_from(">BHHB", body)
            if precision != 8 or n not in (1, 3):
                raise ValueError("only 8-bit files of one or three components are read")
            parts = [Component(body[6 + 3 * i], body[7 + 3 * i] >> 4, body[7 + 3 * i] & 15, body[8 + 3 * i]) for i in range(n)]
            if n == 1:
                parts[0].h = parts[0].v = 1
            h, v = max(c.h for c in parts), max(c.v for c in parts)
            for c in parts:
                c.across, c.down = -(-width // (8 * h)) * c.h, -(-height // (8 * v)) * c.v
                c.own_across, c.own_down = -(-(-(-width * c.h // h)) // 8), -(-(-(-height * c.v // v)) // 8)
                c.coef = np.zeros((c.across * c.down, 64), np.int32)
            image = Image(width, height, parts, quant, comment)
        elif marker == 0xDA:
            if image is None:
                raise ValueError("a scan before the frame")
            end = NEXT_MARKER.search(data, at)
            coded = data[at : end.start() if end else len(data)]
            at += len(coded)
            _read_scan(image, body, coded, tables, restart)
        elif 0xC0 <= marker <= 0xCF:
            raise ValueError(f"only progressive Huffman files are read, not SOF{marker - 0xC0}")
    if image is None:
        raise ValueError("the file has no frame")
    image.comment = comment
    return image


def _read_scan(image: Image, body: bytes, coded: bytes, tables: dict[tuple[int, int], Table], restart: int) -> None:
    n = body[0]
    chosen = [(next(c for c in image.components if c.key == body[1 + 2 * i]), body[2 + 2 * i]) for i in range(n)]
    low, high, before, al = body[1 + 2 * n], body[2 + 2 * n], body[3 + 2 * n] >> 4, body[3 + 2 * n] & 15
    parts = RESTART.split(coded) if restart else [coded]
    if low == 0:
        own = [c for c, _ in chosen]
        if n == 1:
            blocks = np.arange(own[0].across * own[0].down)[own[0].alone()]
            which = np.zeros(len(blocks), np.int64)
            every = restart or len(blocks)
        else:
            h, v = max(c.h for c in image.components), max(c.v for c in image.components)
            which, blocks = _interleaved(-(-image.width // (8 * h)), -(-image.height // (8 * v)), tuple((c.h, c.v, c.across) for c in own))
            every = restart * sum(c.h * c.v for c in own) or len(blocks)
        if before:
            _dc_refine(parts, own, which, blocks, every, al)
        else:
            _dc_first(parts, own, which, blocks, [tables[0, slot >> 4] for _, slot in chosen], every, al)
        return
    comp, slot = chosen[0]
    blocks = comp.alone()
    own = comp.coef[blocks, low : high + 1]
    every = restart or len(own)
    for k, part in enumerate(parts):
        segment = own[k * every : (k + 1) * every]
        table = tables[1, slot & 15]
        if before:
            _ac_refine(Bits(part), segment, table, al)
        elif table.only() == 7 and len(part) == segment.size:
            _ac_first(None, part, segment, table, al)
        else:
            _ac_first(Bits(part), part.replace(b"\xff\x00", b"\xff"), segment, table, al)
    comp.coef[blocks, low : high + 1] = own


def rgb(image: Image) -> np.ndarray:
    """height x width x 3, 8 bits: inverse transform, chroma to full resolution, colour conversion."""
    h, v = max(c.h for c in image.components), max(c.v for c in image.components)
    planes = []
    for c in image.components:
        samples = (c.coef * image.quant[c.quant]).astype(np.float32) @ inverse_transform()
        np.rint(samples, out=samples)
        samples += 128
        plane = samples.clip(0, 255, out=samples).reshape(c.down, c.across, 8, 8).transpose(0, 2, 1, 3).reshape(8 * c.down, 8 * c.across)
        planes.append(np.repeat(np.repeat(plane, v // c.v, axis=0), h // c.h, axis=1)[: image.height, : image.width])
    if len(planes) == 1:
        return np.repeat(planes[0].astype(np.uint8)[:, :, None], 3, axis=2)
    y, cb, cr = planes[0], planes[1] - 128, planes[2] - 128
    out = np.empty((*y.shape, 3), np.uint8)
    for i, channel in enumerate((y + np.float32(1.402) * cr, y - np.float32(0.344136) * cb - np.float32(0.714136) * cr, y + np.float32(1.772) * cb)):
        out[:, :, i] = np.rint(channel, out=channel).clip(0, 255, out=channel)
    return out


def decode(data: bytes) -> np.ndarray:
    """The RGB tensor of a progressive file."""
    return rgb(read_coefficients(data))


def payload_of(image: Image) -> bytes:
    """The bytes that ``encode_payload`` stored."""
    if not (m := re.fullmatch(rb"payload=(\d+)", image.comment)):
        raise ValueError("the file holds no payload")
    coef = np.concatenate([c.coef for c in image.components])[: int(m[1]) // BLOCK]
    magnitude = np.abs(coef)  # the direct coefficient is 2 m + bit in two's complement; the others have sign and magnitude
    upper = magnitude >> 1
    direct = coef[:, 0] >> 1
    upper[:, 0] = np.abs(direct)
    upper = np.where(coef < 0, 127 - upper, upper)
    return (upper << 1 | (magnitude & 1)).astype(np.uint8).tobytes()


# ---------------------------------------------------------------- columns


def feature(pixels: np.ndarray) -> str:
    """Size, mean and spread of each channel, from whole-number sums."""
    flat = pixels.reshape(-1, 3)
    counts = [np.bincount(flat[:, c], minlength=256) for c in range(3)]
    level = np.arange(256)
    total, square = np.array([x @ level for x in counts]), np.array([x @ level**2 for x in counts])
    n = len(flat)
    return f"{pixels.shape[1]}x{pixels.shape[0]};" + ";".join(f"{s / n:.3f},{max(0, q * n - s * s) ** 0.5 / n:.3f}" for s, q in zip(total.tolist(), square.tolist(), strict=True))


def padded(text: str | None) -> tuple[int, bytes]:
    """UTF-8 length, and the bytes with zeros up to a positive multiple of 64."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    return len(raw), raw.ljust(max(BLOCK, -(-len(raw) // BLOCK) * BLOCK), b"\0")


def encode_texts(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, media: each text as a progressive JPEG.  Null and empty texts are one block of zeros."""
    for_python(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [padded(t) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([n for n, _ in got], pa.int64()), pa.array([encode_payload(p) for _, p in got], pa.binary())], ["doc_id", "n_bytes", "media"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_bytes long, media binary")


def decode_media(rows: DataFrame, media: str = "media") -> DataFrame:
    """Add width, height and rgb (row-major tensor bytes); a null, or a file that cannot be read, has nulls and its error."""
    for_python(rows.sparkSession)
    kept = rows.drop("width", "height", "rgb", "error")
    at = kept.columns.index(media)

    def one(data: bytes | None) -> tuple:
        if data is None:
            return None, None, None, None
        try:
            pixels = decode(data)
        except (ValueError, KeyError, IndexError, StopIteration, struct.error) as e:
            return None, None, None, f"{type(e).__name__}: {e}"
        return pixels.shape[1], pixels.shape[0], pixels.tobytes(), None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start in range(0, batch.num_rows, 16):  # tensors are larger than files
                part = batch.slice(start, 16)
                w, h, pixels, error = zip(*map(one, part.column(at).to_pylist()), strict=True)
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(w, pa.int32()), pa.array(h, pa.int32()), pa.array(pixels, pa.binary()), pa.array(error, pa.string())], [*part.schema.names, "width", "height", "rgb", "error"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema)
    return kept.mapInArrow(run, f"{schema}, width int, height int, rgb binary, error string")


MEDIA = "n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def media_features(docs: DataFrame) -> DataFrame:
    """Store each text, read the stored bytes back, and describe both; neither files nor tensors leave the task."""
    for_python(docs.sparkSession)

    def one(text: str | None) -> tuple:
        n, payload = padded(text)
        media = encode_payload(payload)
        image = read_coefficients(media)
        back = payload_of(image)
        return n, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-BLOCK:]), len(media), hashlib.sha256(media).hexdigest(), feature(rgb(image))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        types = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
        names = ["doc_id", *(x.split()[0] for x in MEDIA.split(", "))]
        for batch in batches:
            done = list(zip(*map(one, batch.column(1).to_pylist()), strict=True)) or [()] * len(types)
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(x, t) for x, t in zip(done, types, strict=True))], names)

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, {MEDIA}")
