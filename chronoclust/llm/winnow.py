"""Winnowing: of every ``span`` consecutive hashes the smallest is kept, so two texts that share a run
long enough keep the same member of it."""

from __future__ import annotations

import numpy as np

from .textblocks import _BASE, _BYTE, mix


def _sliding(values: np.ndarray, span: int, pick) -> np.ndarray:
    """``pick`` over each run of ``span`` values, by doubling."""
    done, out = 1, values
    while done < span:
        step = min(done, span - done)
        out = pick(out[: len(out) - step], out[step:])
        done += step
    return out


def picked(hashes: np.ndarray, inside: np.ndarray, rows: np.ndarray, span: int) -> np.ndarray:
    """Indices of the kept hashes, ascending.

    ``inside[i]``: hash i lies within one row (false at least once between two rows); ``rows``: first index of
    each row, and the end. Equal smallest hashes of a window are all kept. A row with fewer than
    ``span`` hashes keeps its smallest.
    """
    n = len(hashes)
    if not n:
        return np.zeros(0, np.int64)
    keep = np.zeros(n, bool)
    gaps = np.concatenate(([0], np.cumsum(~inside)))
    if n >= span:
        low = _sliding(hashes, span, np.minimum)
        low = np.where(gaps[span:] == gaps[: n - span + 1], low, np.uint64(0))  # no window over two rows
        edge = np.zeros(span - 1, np.uint64)
        keep = (_sliding(np.concatenate((edge, low, edge)), span, np.maximum) == hashes) & inside
    for a, b in zip(np.minimum(rows[:-1], n), np.minimum(rows[1:], n), strict=True):
        s = b - a - (gaps[b] - gaps[a])
        if 0 < s < span:
            keep[a + int(np.argmin(hashes[a : a + s]))] = True
    return np.flatnonzero(keep)


_INVERSE = pow(_BASE, -1, 1 << 64)
_tables: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if 0 not in _tables or len(_tables[0][0]) < n:
        size = 1 << max(16, n.bit_length())
        both = []
        for base in (_BASE, _INVERSE):
            t = np.full(size, base, np.uint64)
            t[0] = 1
            both.append(np.cumprod(t, dtype=np.uint64))
        _tables[0] = tuple(both)
    return _tables[0]


def byte_grams(data: np.ndarray, offsets: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Hash of the ``size`` bytes from each position on, whether they lie within one row, and the prefix
    sums and factors from which the hash of any range [a, b) is ``(sums[b] - sums[a]) * down[a]``."""
    n = len(data)
    up, down = _power_tables(n + 1)
    sums = np.zeros(n + 1, np.uint64)
    if n < size:
        return np.zeros(0, np.uint64), np.zeros(0, bool), sums, down
    np.cumsum(_BYTE[data] * up[:n], out=sums[1:])
    out = mix((sums[size:] - sums[: n - size + 1]) * down[: n - size + 1])
    cross = np.zeros(n + 1, np.int64)
    lo = np.maximum(offsets[1:-1] - size + 1, 0)
    np.add.at(cross, lo, 1)
    np.add.at(cross, offsets[1:-1], -1)
    return out, np.cumsum(cross)[: n - size + 1] == 0, sums, down
