"""Vectorised UTF-8 word and shingle hashing over Arrow text columns.

A word is a maximal run of ``[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]`` after A-Z are lowered, that is of ASCII digits,
ASCII letters and every non-ASCII character. All of a slice's texts are hashed by whole-array operations: one
polynomial prefix sum modulo 2^64 gives the hash of any byte range.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401

U64 = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (multiply and xor-shift rounds)."""
    x = x ^ (x >> U64(32))
    x = x * U64(0xD6E8FEB86659FD93)
    x = x ^ (x >> U64(32))
    x = x * U64(0xD6E8FEB86659FD93)
    return x ^ (x >> U64(32))


@lru_cache(1)
def _tables():
    rng = np.random.default_rng(20240229)
    lower = np.arange(256, dtype=np.uint8)
    lower[65:91] += 32
    letter = np.zeros(256, bool)
    letter[48:58] = letter[65:91] = letter[97:123] = letter[128:] = True
    values = rng.integers(0, 1 << 63, 256, dtype=np.uint64) * U64(2) + U64(1)
    return letter, values[lower], rng.integers(0, 1 << 63, 64, dtype=np.uint64) * U64(2) + U64(1)


class _Powers:
    size, up, down = 0, None, None

    @classmethod
    def get(cls, n: int):
        if n > cls.size:
            cls.size = max(n, 1 << 20)
            for name, base in (("up", _BASE), ("down", _INVERSE)):
                p = np.full(cls.size, U64(base))
                p[0] = 1
                setattr(cls, name, np.multiply.accumulate(p))
        return cls.up, cls.down


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of all texts end to end, and n + 1 offsets. Null is empty."""
    column = pa.compute.fill_null(column.cast(pa.large_string()), "")
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = column.buffers()[2]
    raw = np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]] if data is not None and len(offsets) else np.zeros(0, np.uint8)
    return raw, offsets - offsets[0]


class Words:
    """Words of a slice: ``start`` and ``end`` (byte offsets), ``hash``, ``first`` (n + 1 word offsets by text)."""

    def __init__(self, column: pa.Array):
        letter, values, self._multipliers = _tables()
        self.raw, self.offsets = text_bytes(column)
        n = len(self.raw)
        inside = letter[self.raw]
        begins, ends = inside.copy(), inside.copy()
        if n:
            begins[1:] &= ~inside[:-1]
            ends[:-1] &= ~inside[1:]
            cuts = self.offsets[1:-1]
            cuts = cuts[(cuts > 0) & (cuts < n)]
            begins[cuts] |= inside[cuts]
            ends[cuts - 1] |= inside[cuts - 1]
        self.start, self.end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
        up, down = _Powers.get(n + 1)
        sums = np.zeros(n + 1, U64)
        np.cumsum(values[self.raw] * up[:n], out=sums[1:])
        self.hash = mix((sums[self.end] - sums[self.start]) * down[self.start])
        self.first = np.searchsorted(self.start, self.offsets)

    def shingles(self, k: int) -> tuple[np.ndarray, np.ndarray]:
        """Hash of the k words from each word on, and whether they lie in one text."""
        n = len(self.hash)
        if n < k:
            return np.zeros(0, U64), np.zeros(0, bool)
        out = np.full(n - k + 1, U64(k))
        for j in range(k):
            out += self.hash[j : n - k + 1 + j] * self._multipliers[j]
        counts = np.diff(self.first)
        last = np.repeat(self.first[1:], counts)
        return mix(out), np.arange(n - k + 1) + k <= last[: n - k + 1]

    def text(self, i: int, j: int) -> list[str]:
        """Words i to j, lowered."""
        return [bytes(self.raw[a:b]).lower().decode("utf-8", "replace") for a, b in zip(self.start[i:j], self.end[i:j], strict=True)]
