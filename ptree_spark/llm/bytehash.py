"""Vectorised hashing of byte windows and words.

A text is one uint8 array. The hash of bytes [p, q) is (S[q] - S[p]) * M**-p mod 2**64, where S is the running sum of
T[byte] * M**position; so every window costs two look-ups whatever its length.
"""

from __future__ import annotations

import ctypes

import numpy as np
import pyarrow as pa

_M = 0x9E3779B97F4A7C15 | 1
_TABLE = np.random.Generator(np.random.PCG64(20240607)).integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


_HELD: dict[str, object] = {}


def held(name: str, make):
    """The one large object that a worker keeps from task to task: asking for another lets the last one go."""
    if name not in _HELD:
        _HELD.clear()
        _HELD[name] = make()
    return _HELD[name]


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    n = -(-n // (1 << 18)) << 18

    def make():
        up, down = np.full(n, _M, np.uint64), np.full(n, pow(_M, -1, 2**64), np.uint64)
        up[0] = down[0] = 1
        return np.cumprod(up), np.cumprod(down)

    have = next((v for k, v in _HELD.items() if k.startswith("powers") and len(v[0]) >= n), None)
    return have or held(f"powers {n}", make)


def small(batches, rows: int = 1000):
    """The same batches in slices of fewer rows, so that copies made of them stay small; gives free memory back at the end of a task."""
    try:
        for b in batches:
            for i in range(0, b.num_rows, rows):
                yield b.slice(i, rows)
    finally:
        give_back()


def give_back() -> None:
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


class Rolling:
    """Prefix sums of one byte array; window(p, q) hashes bytes [p, q) for arrays p, q."""

    def __init__(self, data: np.ndarray):
        n = len(data)
        self.up, self.down = powers(n + 1)
        self.sums = np.empty(n + 1, np.uint64)
        self.sums[0] = 0
        terms = _TABLE[data]
        terms *= self.up[:n]
        np.cumsum(terms, out=self.sums[1:])

    def fixed(self, k: int) -> np.ndarray:
        """Hashes of all windows of k bytes."""
        n = len(self.sums) - k
        out = self.sums[k:] - self.sums[:n]
        out *= self.down[:n]
        return mix(out)

    def window(self, p: np.ndarray, q: np.ndarray) -> np.ndarray:
        return mix((self.sums[q] - self.sums[p]) * self.down[p])


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads all bits (in place on a fresh array)."""
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    return x


def combine(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Order-sensitive combination of two hash arrays."""
    return mix((a * np.uint64(0xC2B2AE3D27D4EB4F)) + (b ^ (b >> np.uint64(29))) * np.uint64(0x165667B19E3779F9))


def joined(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """One byte array of all texts with a blank after each, and the n + 1 starts."""
    lens = np.fromiter((len(t) + 1 for t in texts), np.int64, len(texts))
    starts = np.zeros(len(texts) + 1, np.int64)
    np.cumsum(lens, out=starts[1:])
    return np.frombuffer(b" ".join(texts) + b" ", np.uint8), starts


def word_bounds(data: np.ndarray, is_word: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of maximal runs of bytes whose is_word entry is true."""
    inside = np.zeros(len(data) + 2, np.int8)
    inside[1:-1] = is_word[data]
    edge = np.diff(inside)
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)


def groups_of(sizes, most: int):
    """Ranges (i, j) of consecutive items whose sizes add up to about `most`."""
    i = total = 0
    for j, s in enumerate(sizes):
        if total and total + s > most:
            yield i, j
            i, total = j, 0
        total += s
    if i < len(sizes):
        yield i, len(sizes)
