"""Vectorised word, shingle and line hashing over whole Arrow string columns.

One chunk is a run of whole rows (about ``CHUNK_BYTES`` of text, more only when
one row alone is longer).  Every hash of a word or of ``n`` consecutive words is
a difference of two prefix sums, so no Python loop runs over words.  Words are
``[^\\x20\\x09-\\x0D]+`` throughout; those six bytes never occur inside a
multi-byte UTF-8 sequence, so splitting bytes equals splitting code points.

Fingerprints have 64 bits.  Two different words collide with probability about
``vocabulary ** 2 / 2 ** 65``.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CHUNK_BYTES = 1 << 19

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32

U64 = np.uint64
_MIX_A, _MIX_B = U64(0xBF58476D1CE4E5B9), U64(0x94D049BB133111EB)
#: Odd multipliers of the polynomial hashes (byte level, word level, second word level).
_BASES = (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F)


def mix(x: np.ndarray) -> np.ndarray:
    """Scramble 64-bit values so that every output bit depends on every input bit."""
    x = x ^ (x >> U64(30))
    x = x * _MIX_A
    x ^= x >> U64(27)
    x *= _MIX_B
    x ^= x >> U64(31)
    return x


_BYTE = mix(np.arange(1, 257, dtype=U64) * U64(0x9E3779B97F4A7C15))
_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _power_tables(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of ``base`` and of its inverse modulo 2**64, at least ``n`` of each."""
    have = _powers.get(base)
    if have is None or len(have[0]) < n:
        size = max(1 << 16, 1 << int(n - 1).bit_length() if n > 1 else 1)
        inverse = pow(base, -1, 1 << 64)
        tables = []
        for b in (base, inverse):
            t = np.full(size, b, U64)
            t[0] = 1
            tables.append(np.cumprod(t, dtype=U64))
        have = _powers[base] = (tables[0], tables[1])
    return have


class PrefixHash:
    """Hashes of arbitrary intervals of a sequence of 64-bit symbols."""

    def __init__(self, symbols: np.ndarray, base: int):
        n = len(symbols)
        self.power, self.inverse = _power_tables(base, n + 1)
        self.sums = np.zeros(n + 1, U64)
        np.cumsum(symbols * self.power[:n], dtype=U64, out=self.sums[1:])

    def of(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        """Fingerprints of ``symbols[start:stop]``; the length is part of them."""
        raw = (self.sums[stop] - self.sums[start]) * self.inverse[start]
        return mix(raw + (stop - start).astype(U64) * _MIX_B)


@dataclass
class Chunk:
    """Whole rows ``[first, first + len(self))`` of a column, as bytes."""

    first: int
    data: np.ndarray
    offsets: np.ndarray  # int64, one more than rows, from 0
    lower: bool = False

    def __len__(self) -> int:
        return len(self.offsets) - 1

    @cached_property
    def _edges(self) -> tuple[np.ndarray, np.ndarray]:
        inside = ~_SPACE[self.data]
        n = len(inside)
        opens, closes = np.empty(n, bool), np.empty(n, bool)
        if n:
            opens[0], closes[-1] = True, True
            opens[1:], closes[:-1] = ~inside[:-1], ~inside[1:]
            lo, hi = self.offsets[:-1], self.offsets[1:]
            full = hi > lo
            opens[lo[full]] = True
            closes[hi[full] - 1] = True
        return np.flatnonzero(opens & inside), np.flatnonzero(closes & inside) + 1

    @property
    def starts(self) -> np.ndarray:
        return self._edges[0]

    @property
    def stops(self) -> np.ndarray:
        return self._edges[1]

    @cached_property
    def bytes_hash(self) -> PrefixHash:
        return PrefixHash(_BYTE[_LOWER[self.data] if self.lower else self.data], _BASES[0])

    @cached_property
    def words(self) -> np.ndarray:
        """A fingerprint for every word, row after row."""
        return self.bytes_hash.of(self.starts, self.stops)

    @cached_property
    def bounds(self) -> np.ndarray:
        """Words of row i are ``words[bounds[i]:bounds[i + 1]]``."""
        return np.searchsorted(self.starts, self.offsets)

    @cached_property
    def word_row(self) -> np.ndarray:
        return np.repeat(np.arange(len(self)), np.diff(self.bounds))

    @cached_property
    def word_hash(self) -> PrefixHash:
        return PrefixHash(self.words, _BASES[1])

    @cached_property
    def second_hash(self) -> PrefixHash:
        return PrefixHash(self.words ^ U64(0x5851F42D4C957F2D), _BASES[2])

    def shingles(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Fingerprints of all n-word windows inside rows, and the index of their first word."""
        at = np.arange(max(0, len(self.words) - n + 1))
        if len(at):
            at = at[at + n <= self.bounds[self.word_row[at] + 1]]
        return self.word_hash.of(at, at + n), at


def chunks(texts: pa.Array | pa.ChunkedArray, limit: int = CHUNK_BYTES, lower: bool = False) -> Iterator[Chunk]:
    """Cut a string column (nulls read as empty) into chunks of whole rows."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    if texts.null_count:
        texts = pc.fill_null(texts, "")
    n = len(texts)
    if not n:
        return
    _, offsets, data = texts.buffers()  # read where they are; only offsets are copied
    width = np.int64 if pa.types.is_large_string(texts.type) else np.int32
    at = np.frombuffer(offsets, width)[texts.offset : texts.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.empty(0, np.uint8)
    first = 0
    while first < n:
        last = max(first + 1, int(np.searchsorted(at, at[first] + limit, "right")) - 1)
        last = min(last, n)
        yield Chunk(first, raw[at[first] : at[last]], at[first : last + 1] - at[first], lower)
        first = last


def row_sums(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Sum of ``values[bounds[i]:bounds[i + 1]]`` for every i."""
    sums = np.zeros(len(values) + 1, values.dtype if values.dtype.kind == "f" else np.int64)
    np.cumsum(values, out=sums[1:])
    return sums[bounds[1:]] - sums[bounds[:-1]]
