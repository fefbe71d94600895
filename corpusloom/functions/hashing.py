"""Hashes that any engine computes alike, and uniforms keyed by a row's own columns.

A keyed uniform is a deterministic expression: it can be pushed down, gives the
same sample under any partitioning, and survives a retried task.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column
from pyspark.sql import functions as F

MERSENNE31 = (1 << 31) - 1


def md5_int(text: Column, digits: int = 13) -> Column:
    """The first hex digits (13 at most) of a text's md5 as a whole number."""
    return F.conv(F.substring(F.md5(text), 1, digits), 16, 10).cast("long")


def md5_int_sql(text: str, digits: int = 13) -> str:
    return f"('0x' || substr(md5({text}), 1, {digits}))::BIGINT"


def u01(seed: int | str, *keys: Column) -> Column:
    """Uniform in (0, 1) from the keys and the seed: 52 bits of an md5."""
    return (md5_int(F.concat_ws(":", *[k.cast("string") for k in keys], F.lit(str(seed)))) + F.lit(0.5)) / F.lit(float(1 << 52))


def u01_sql(seed: int | str, *keys: str) -> str:
    text = " || ':' || ".join([*keys, f"'{seed}'"])
    return f"(({md5_int_sql(text)} + 0.5::DOUBLE) / 4503599627370496.0::DOUBLE)"


def slot(word: Column, n: int) -> Column:
    """Feature slot of a word: 32 bits of its md5 modulo n."""
    return F.pmod(md5_int(word, 8), F.lit(n))


def slot_sql(word: str, n: int) -> str:
    return f"({md5_int_sql(word, 8)} % {n})"


def permutations(k: int) -> list[tuple[int, int]]:
    """k pairs (a, b) of the hash family (a x + b) mod (2^31 - 1); products stay under 2^62."""
    part = lambda tag, i: int(hashlib.md5(f"{tag}{i}".encode()).hexdigest()[:8], 16) % (MERSENNE31 - 1) + 1
    return [(part("a", i), part("b", i)) for i in range(k)]
