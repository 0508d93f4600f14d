"""Word shingles of UTF-8 rows as 64-bit hashes, in numpy over whole batches."""

from __future__ import annotations

import numpy as np

from .common import U64, mix64

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
_PLACES = mix64(np.arange(1, 65, dtype=np.uint64))
_BYTES = mix64(np.arange(1000, 1256, dtype=np.uint64))


_HELD: list[np.ndarray] = []


def _powers(n: int) -> list[np.ndarray]:
    """Powers 0 to n at least of the base and of its inverse; only the longest so far are held."""
    if not _HELD or len(_HELD[0]) <= n:
        _HELD.clear()
        with np.errstate(over="ignore"):
            for base in (_BASE, _INVERSE):
                x = np.full(n + 1, base, dtype=np.uint64)
                x[0] = 1
                _HELD.append(np.multiply.accumulate(x))
    return _HELD


class SpanHashes:
    """64-bit hashes of any spans of a byte array, from prefix sums of a polynomial with random byte values."""

    def __init__(self, data: np.ndarray):
        power, self.inverse = _powers(1 << max(12, len(data).bit_length()))
        with np.errstate(over="ignore"):
            self.total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_BYTES[data] * power[: len(data)])])

    def of(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            h = (self.total[ends] - self.total[starts]) * self.inverse[starts]
            return mix64(h + mix64((ends - starts).astype(np.uint64)))

    def of_length(self, n: int) -> np.ndarray:
        """The hash of the n bytes from each place on."""
        last = len(self.total) - n
        with np.errstate(over="ignore"):
            h = (self.total[n:] - self.total[:last]) * self.inverse[:last]
            return mix64(h + mix64(np.array([n], np.uint64)))


def word_hashes(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash of every word (a run without ASCII white space, A-Z lower-cased), and the offsets of the rows in them."""
    n = len(data)
    if n == 0:
        return np.zeros(0, np.uint64), np.zeros(len(offsets), np.int64)
    space = _SPACE[data]
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True  # rows end words
    before, after = np.concatenate([[True], space[:-1]]), np.concatenate([space[1:], [True]])
    starts = np.flatnonzero(~space & (before | edge[:-1]))
    ends = np.flatnonzero(~space & (after | edge[1:])) + 1
    return SpanHashes(_LOWER[data]).of(starts, ends), np.searchsorted(starts, offsets)


def shingle_sets(data: np.ndarray, offsets: np.ndarray, k: int = 5) -> list[np.ndarray]:
    """Sorted distinct k-word shingle hashes of each row; the whole sequence as one where words are fewer."""
    h, at = word_hashes(data, offsets)
    with np.errstate(over="ignore"):
        g = np.zeros(max(0, len(h) - k + 1), np.uint64)
        for i in range(k):
            g += h[i : len(h) - k + 1 + i] * _PLACES[i] if len(g) else g
        g = mix64(g)
        out = []
        for a, b in zip(at[:-1], at[1:], strict=True):
            if b - a >= k:
                out.append(np.unique(g[a : b - k + 1]))
            elif b > a:
                out.append(mix64(np.sum(h[a:b] * _PLACES[k : k + b - a], keepdims=True) + U64(b - a)))
            else:
                out.append(np.zeros(0, np.uint64))
    return out
