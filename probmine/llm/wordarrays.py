"""Words of many texts as flat numpy arrays, with 64-bit hashes, straight from UTF-8 bytes.

A word is a run of bytes other than space, tab, line feed, vertical tab, form feed and carriage
return. These are all ASCII, so bytes and code points give the same words.
"""

from __future__ import annotations

import numpy as np

IS_SPACE = np.zeros(256, bool)
IS_SPACE[[32, 9, 10, 11, 12, 13]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

_rng = np.random.Generator(np.random.PCG64(20240601))
_BYTE_VALUE = _rng.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_powers = np.ones(1, np.uint64)
_inverses = np.ones(1, np.uint64)


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _powers, _inverses
    if len(_powers) < n:
        size = max(n, 1 << 20)
        a = np.full(size, _BASE, np.uint64)
        b = np.full(size, _INVERSE, np.uint64)
        a[0] = b[0] = 1
        _powers, _inverses = np.cumprod(a), np.cumprod(b)
    return _powers[:n], _inverses[:n]


def mixed(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit scramble."""
    x = x.copy()
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


class RangeHash:
    """Hash of any byte range of one buffer: equal ranges have equal hashes."""

    def __init__(self, data: np.ndarray):
        powers, self._undo = _power_tables(len(data) + 1)
        self._sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(_BYTE_VALUE[data] * powers[: len(data)], out=self._sums[1:])

    def of(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        body = (self._sums[ends] - self._sums[starts]) * self._undo[starts]
        return mixed(body + (ends - starts).astype(np.uint64))


def word_bounds(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and text numbers of all words; bounds are the texts' offsets."""
    inside = ~IS_SPACE[data]
    n = len(data)
    if not n:
        empty = np.zeros(0, np.int64)
        return empty, empty, empty
    first = np.empty(n, bool)
    first[0] = True
    first[1:] = ~inside[:-1]
    edges = bounds[1:-1]
    first[edges[edges < n]] = True
    last = np.empty(n, bool)
    last[-1] = True
    last[:-1] = first[1:] & inside[1:] | ~inside[1:]
    starts = np.flatnonzero(inside & first)
    ends = np.flatnonzero(inside & last) + 1
    return starts, ends, np.searchsorted(bounds, starts, side="right") - 1


def window_hashes(words: np.ndarray, owner: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions at which `width` words of one text start, and the hashes of those windows."""
    n = len(words) - width + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    total = np.zeros(n, np.uint64)
    for k in range(width):
        total *= np.uint64(0xD6E8FEB86659FD93)
        total += words[k : k + n]
    at = np.flatnonzero(owner[:n] == owner[width - 1 :])
    return at, mixed(total[at])


def covered(at: np.ndarray, width: int, n: int) -> np.ndarray:
    """Which of n words lie in a window of `width` words that starts at one of `at`."""
    steps = np.bincount(at, minlength=n + 1) - np.bincount(np.minimum(at + width, n), minlength=n + 1)
    return np.cumsum(steps[:-1]) > 0


def per_text(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Sums of byte-wise values over each text."""
    sums = np.zeros(len(values) + 1, np.int64)
    np.cumsum(values, out=sums[1:])
    return sums[bounds[1:]] - sums[bounds[:-1]]
