"""Whole blocks of texts as NumPy arrays: words, word hashes and shingle hashes.

A block is a run of rows of one Arrow batch with at most ``BLOCK_BYTES`` bytes of text (or one
longer text), so memory does not depend on how many rows a batch has.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

BLOCK_BYTES = 1 << 20
SLICE_ROWS = 512
_U = np.uint64
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit hash: every input bit reaches every output bit."""
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


_BYTE = mix(np.arange(1, 257, dtype=np.uint64) * _U(0x9E3779B97F4A7C15))
_BASE = 0xD1342543DE82EF95
_powers = np.ones(1, np.uint64)


def powers(n: int) -> np.ndarray:
    global _powers
    if len(_powers) < n:
        grown = np.full(max(n, 2 * len(_powers)), _BASE, np.uint64)
        grown[0] = 1
        _powers = np.cumprod(grown, dtype=np.uint64)
    return _powers


_LANE = mix(np.arange(1, 4097, dtype=np.uint64) * _U(0xC2B2AE3D27D4EB4F)) | _U(1)


def blocks(column: pa.Array, limit: int = BLOCK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """``(first row, end row, bytes, offsets)`` of runs of rows; null texts are empty."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    for begin in range(0, len(column), SLICE_ROWS):  # conversions copy a slice at a time
        part = pc.fill_null(column.slice(begin, SLICE_ROWS), "").cast(pa.large_string())
        off = np.frombuffer(part.buffers()[1], np.int64)[part.offset : part.offset + len(part) + 1]
        raw = np.frombuffer(part.buffers()[2] or b"", np.uint8)
        first = 0
        while first < len(part):
            end = min(max(first + 1, int(np.searchsorted(off, off[first] + limit, "right")) - 1), len(part))
            yield begin + first, begin + end, raw[off[first] : off[end]], off[first : end + 1] - off[first]
            first = end
    pa.default_memory_pool().release_unused()


@dataclass
class Words:
    """start, end (bytes in the block) and hash of each word; row_at[i]: first word of row i."""

    start: np.ndarray
    end: np.ndarray
    hash: np.ndarray
    row_at: np.ndarray

    def shingles(self, k: int) -> tuple[np.ndarray, np.ndarray]:
        """Hash of the k words from each word on, and whether they all lie in one row."""
        n = len(self.hash)
        if n < k:
            return np.zeros(0, np.uint64), np.zeros(0, bool)
        out = np.zeros(n - k + 1, np.uint64)
        for j in range(k):
            out += self.hash[j : n - k + 1 + j] * _LANE[j]
        row = np.searchsorted(self.row_at, np.arange(n), "right")
        return mix(out), row[: n - k + 1] == row[k - 1 :]


def words(data: np.ndarray, offsets: np.ndarray, lower: bool = False) -> Words:
    """Words are maximal runs of bytes other than space and 0x09-0x0D, within a row."""
    n = len(data)
    if lower:
        data = _LOWER[data]
    solid = np.concatenate(([False], ~_SPACE[data], [False]))
    cut = np.zeros(n + 1, bool)
    cut[offsets] = True
    start = np.flatnonzero(solid[1:] & (~solid[:-1] | cut))
    end = np.flatnonzero(solid[:-1] & (~solid[1:] | cut))
    if not len(start):
        return Words(start, end, np.zeros(0, np.uint64), np.zeros(len(offsets), np.int64))
    length = end - start
    solid = np.flatnonzero(solid[1:-1])
    rank = np.arange(len(solid)) - np.repeat(np.cumsum(length) - length, length)
    value = _BYTE[data[solid]] * powers(int(length.max()) + 1)[rank]
    return Words(start, end, mix(np.add.reduceat(value, np.cumsum(length) - length)), np.searchsorted(start, offsets))


def sequence_hash(hashes: np.ndarray) -> int:
    """Hash of a short whole sequence (fewer words than a shingle)."""
    return int(mix(np.array([np.sum(hashes * _LANE[: len(hashes)]) + _U(len(hashes) * 977)], np.uint64))[0])
