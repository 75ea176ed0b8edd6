"""Array kernels on Arrow text columns: many texts at once, no loop over words or bytes.

Texts lie end to end in one byte array.  A prefix polynomial hash over it
gives the hash of any slice in constant time, so words, word tuples and byte
windows are hashed by array arithmetic modulo 2**64.  Each byte first maps to
a fixed random 64-bit value.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U64 = np.uint64
_RANDOM = np.random.Generator(np.random.PCG64(20240131))
BYTE_VALUE = _RANDOM.integers(0, 2**64, 256, dtype=U64)
BASE = 0x9E3779B97F4A7C15 | 1
BASE_INVERSE = pow(BASE, -1, 2**64)
PIECE_BYTES = 2 << 20

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[ord("A") : ord("Z") + 1] += 32
LOWER_VALUE = BYTE_VALUE[_LOWER]
SPACE_SEPARATED = np.ones(256, dtype=bool)
SPACE_SEPARATED[[0x20, *range(0x09, 0x0E)]] = False
ALPHANUMERIC = np.zeros(256, dtype=bool)
ALPHANUMERIC[[*range(0x30, 0x3A), *range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)]] = True

_powers: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, kept between calls."""
    have = _powers.get(base)
    if have is None or len(have) < n:
        out = np.full(max(n, PIECE_BYTES + 4096), base, dtype=U64)
        out[0] = 1
        np.cumprod(out, out=out)
        _powers[base] = have = out if len(out) <= 4 * PIECE_BYTES else have if have is not None and len(have) >= n else out
    return have[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: spreads every input bit over the output."""
    x = x ^ (x >> U64(33))
    x *= U64(0xFF51AFD7ED558CCD)
    x ^= x >> U64(33)
    x *= U64(0xC4CEB9FE1A85EC53)
    x ^= x >> U64(33)
    return x


def pieces(batches: Iterator[pa.RecordBatch], column: str, limit: int = PIECE_BYTES) -> Iterator[pa.RecordBatch]:
    """Slices of the batches with at most ``limit`` bytes in ``column``; a longer text comes alone."""
    for batch in batches:
        ends = np.cumsum(np.nan_to_num(pc.binary_length(batch.column(column)).to_numpy(zero_copy_only=False)).astype(np.int64))
        at = 0
        while at < batch.num_rows:
            before = ends[at - 1] if at else 0
            upto = max(at + 1, int(np.searchsorted(ends, before + limit, side="right")))
            yield batch.slice(at, upto - at)
            at = upto


@dataclass
class Texts:
    """``data`` holds all texts end to end; text i is ``data[start[i]:start[i + 1]]``.  A null is an empty text."""

    data: np.ndarray
    start: np.ndarray

    @classmethod
    def of(cls, column: pa.Array) -> Texts:
        column = pc.fill_null(column.cast(pa.large_binary()), b"")
        offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + len(column) + 1]
        body = column.buffers()[2]
        data = np.frombuffer(body, dtype=np.uint8) if body is not None and body.size else np.zeros(0, dtype=np.uint8)
        return cls(data[offsets[0] : offsets[-1]], offsets - offsets[0])

    def __len__(self) -> int:
        return len(self.start) - 1

    @property
    def sizes(self) -> np.ndarray:
        return np.diff(self.start)


class PrefixHash:
    """Hashes of slices [a, b) of one byte array."""

    def __init__(self, data: np.ndarray, values: np.ndarray = BYTE_VALUE):
        n = len(data)
        self.sums = np.zeros(n + 1, dtype=U64)
        terms = values[data]
        terms *= powers(BASE, n)
        np.cumsum(terms, out=self.sums[1:])
        self.inverse = powers(BASE_INVERSE, n + 1)

    def raw(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return (self.sums[b] - self.sums[a]) * self.inverse[a]

    def of(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The length goes in, so slices of value zero differ by length."""
        return mix(self.raw(a, b) + (b - a).astype(U64))

    def windows(self, width: int) -> np.ndarray:
        """``of(i, i + width)`` for every i at which it fits."""
        if len(self.sums) <= width:
            return np.zeros(0, dtype=U64)
        out = self.sums[width:] - self.sums[:-width]
        out *= self.inverse[: len(out)]
        out += U64(width)
        return mix(out)


@dataclass
class Words:
    """Words of several texts in order: where they stand, their hashes, and the text of each."""

    begin: np.ndarray
    end: np.ndarray
    hash: np.ndarray
    text: np.ndarray
    first: np.ndarray
    """Text i has the words first[i] .. first[i + 1] - 1."""

    def tuples(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Hash of each n consecutive words of one text, and the index of its first word."""
        m = len(self.hash) - n + 1
        if m <= 0:
            return np.zeros(0, dtype=U64), np.zeros(0, dtype=np.int64)
        out = self.hash[:m].copy()
        for k in range(1, n):
            out *= U64(0x9FB21C651E98DF25)
            out += self.hash[k : m + k]
        at = np.flatnonzero(self.text[:m] == self.text[n - 1 :])
        return mix(out[at] + U64(n)), at


def words_of(texts: Texts, inside: np.ndarray) -> Words:
    """Longest runs of bytes with ``inside[byte]`` that stay within a text; A-Z count as a-z."""
    data, n = texts.data, len(texts.data)
    is_word = np.zeros(n + 2, dtype=bool)
    is_word[1:-1] = inside[data]
    border = np.zeros(n + 1, dtype=bool)
    border[texts.start] = True
    begin = np.flatnonzero(is_word[1:] & (~is_word[:-1] | border))
    end = np.flatnonzero(is_word[:-1] & (~is_word[1:] | border))
    text = np.searchsorted(texts.start, begin, side="right") - 1
    first = np.searchsorted(begin, texts.start, side="left")
    hashed = PrefixHash(data, LOWER_VALUE).of(begin, end) if len(begin) else np.zeros(0, dtype=U64)
    return Words(begin, end, hashed, text, first)


def running_min(x: np.ndarray, width: int) -> np.ndarray:
    """min(x[i:i + width]) for every i at which the window fits, by doubling."""
    if len(x) < width:
        return x[:0]
    out, have = x, 1
    while 2 * have <= width:
        out = np.minimum(out[:-have], out[have:])
        have *= 2
    rest = width - have
    return np.minimum(out[: len(out) - rest], out[rest:]) if rest else out


def winnowed(x: np.ndarray, width: int) -> np.ndarray:
    """Mask of the positions that hold the minimum of some window of ``width`` values."""
    if not len(x):
        return np.zeros(0, dtype=bool)
    width = min(width, len(x))
    low = running_min(x, width)
    pad = np.zeros(width - 1, dtype=x.dtype)
    most = ~running_min(~np.concatenate([pad, low, pad]), width)
    return most == x
