"""Texts of an Arrow batch as one array of code points."""

from __future__ import annotations

from functools import lru_cache

import numpy as np

SPACE = 32


def joined(texts: list[str | None], lower: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Code points of all texts one after another, and where each begins (one more entry for the end).  Null counts as empty."""
    own = [(t.lower() if lower else t) if t else "" for t in texts]
    starts = np.zeros(len(own) + 1, np.int64)
    np.cumsum([len(t) for t in own], out=starts[1:])
    return np.frombuffer("".join(own).encode("utf-32-le", "surrogatepass"), np.uint32), starts


@lru_cache(maxsize=1)
def letters() -> np.ndarray:
    """For each code point, whether it is a letter."""
    return np.fromiter((chr(c).isalpha() for c in range(0x110000)), np.bool_, 0x110000)


def back(values: np.ndarray, starts: np.ndarray, n: int, fill: int) -> np.ndarray:
    """The value n places earlier in the same text, ``fill`` before its first."""
    out = np.empty_like(values)
    out[n:] = values[: len(values) - n] if n <= len(values) else values[:0]
    out[:n] = fill
    for k in range(n):
        at = starts[:-1] + k
        out[at[at < starts[1:]]] = fill
    return out


def mixed(keys: np.ndarray) -> np.ndarray:
    """Spread 64-bit keys (a finaliser of multiplications and shifts)."""
    k = keys ^ (keys >> np.uint64(33))
    k = k * np.uint64(0xFF51AFD7ED558CCD)
    return k ^ (k >> np.uint64(33))
