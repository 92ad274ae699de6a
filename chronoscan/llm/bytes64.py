"""Words, shingles and windows of many texts at once, as 64-bit content hashes over Arrow's byte buffers.

A name depends on bytes alone, never on a process, a partition or an order, so equal content has equal names everywhere.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

U = np.uint64
_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective scrambling of 64 bits."""
    x = x ^ (x >> U(33))
    x = x * U(0xFF51AFD7ED558CCD)
    x = x ^ (x >> U(29))
    x = x * U(0xC4CEB9FE1A85EC53)
    return x ^ (x >> U(32))


_BYTE = mix(np.arange(1, 257, dtype=U) * U(0x9E3779B97F4A7C15))
_BASE = 0x2545F4914F6CDD1F | 3  # odd, and one less is twice an odd number
_INVERSE = pow(_BASE, -1, 1 << 64)
_powers: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    held = _powers.get(base)
    if held is None or len(held) < n:
        held = np.full(max(n, 1 << 16), U(base))
        held[0] = 1
        held = _powers[base] = np.multiply.accumulate(held)
    return held[:n]


def spans_hash(values: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hash of values[start:end] for each pair, by one prefix sum of a polynomial."""
    sums = np.zeros(len(values) + 1, U)
    np.cumsum(values * powers(_BASE, len(values)), out=sums[1:])
    inverse = powers(_INVERSE, len(values) + 1)
    return mix((sums[end] - sums[start]) * inverse[start] + (end - start).astype(U) * U(0xD6E8FEB86659FD93))


@dataclass
class Chunk:
    """Rows first..last of a batch: bytes of their texts, and where each text starts."""

    first: int
    last: int
    data: np.ndarray
    offsets: np.ndarray

    def word_spans(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(start, end) of each word in the bytes, and the first word of each text, with a last entry behind."""
        solid = ~_SPACE[self.data]
        begins, ends = solid.copy(), solid.copy()
        begins[1:] &= ~solid[:-1]
        ends[:-1] &= ~solid[1:]
        o = self.offsets
        inner = o[(o > 0) & (o < len(solid))]
        begins[inner] = solid[inner]
        ends[inner - 1] = solid[inner - 1]
        start = np.flatnonzero(begins)
        return start, np.flatnonzero(ends) + 1, np.searchsorted(start, o)

    def words(self, lower: bool) -> tuple[np.ndarray, np.ndarray]:
        """Hash of each word, and the first word of each text, with a last entry behind."""
        start, end, first = self.word_spans()
        data = _LOWER[self.data] if lower else self.data
        return spans_hash(_BYTE[data], start, end), first


def chunks(texts: pa.Array, most: int = 2 << 20) -> Iterator[Chunk]:
    """The rows in groups of about `most` bytes; a longer text is a group of its own."""
    _, offsets, data = texts.buffers()
    o = np.frombuffer(offsets, np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    b = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    at = 0
    while at < len(texts):
        to = max(at + 1, int(np.searchsorted(o, o[at] + most, "right")) - 1)
        yield Chunk(at, to, b[o[at] : o[to]], o[at : to + 1] - o[at])
        at = to


def shingles(chunk: Chunk, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each k-word shingle of lower-cased texts, and the first of each text; fewer words are one shingle."""
    h, first = chunk.words(lower=True)
    n = np.diff(first)
    count = np.where(n >= k, n - k + 1, (n > 0).astype(n.dtype))
    begin = np.concatenate([[0], np.cumsum(count)])
    start = np.arange(begin[-1]) + np.repeat(first[:-1] - begin[:-1], count)
    end = np.minimum(start + k, np.repeat(first[1:], count))
    return spans_hash(h, start, end), begin
