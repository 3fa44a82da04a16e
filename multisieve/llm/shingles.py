"""Word-shingle sets of whole texts as sorted 64-bit hashes, vectorised per batch."""

from __future__ import annotations

import numpy as np

_MUL = np.uint64(0x9E3779B97F4A7C15)
_BASE = 0x100000001B3  # odd, so it has an inverse modulo 2^64
_INVERSE = pow(_BASE, -1, 1 << 64)
CHUNK = 1 << 20

_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[65:91] += 32
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit hash (a bijection that spreads every bit)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class _Powers:
    def __init__(self):
        self.up = self.down = np.ones(0, dtype=np.uint64)

    def get(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = max(n, CHUNK + 4096)
            for name, base in (("up", _BASE), ("down", _INVERSE)):
                factors = np.full(size, base, dtype=np.uint64)
                factors[0] = 1
                setattr(self, name, np.cumprod(factors, dtype=np.uint64))
        return self.up[:n], self.down[:n]


_POWERS = _Powers()


def _word_hashes(raw: np.ndarray) -> np.ndarray:
    """Hash of each space-separated word of a byte vector."""
    space = _SPACE[raw]
    edge = np.diff(np.concatenate([[True], space, [True]]).astype(np.int8))
    start, stop = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
    if not len(start):
        return np.zeros(0, dtype=np.uint64)
    up, down = _POWERS.get(len(raw))
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum((_FOLD[raw].astype(np.uint64) + np.uint64(1)) * up)])
    return mix((sums[stop] - sums[start]) * down[start] + (stop - start).astype(np.uint64) * _MUL)


def words(text: bytes) -> np.ndarray:
    """Word hashes of one text, in order; long texts go chunk by chunk, cut at spaces."""
    raw = np.frombuffer(text, dtype=np.uint8)
    if len(raw) <= CHUNK:
        return _word_hashes(raw)
    parts, at = [], 0
    while at < len(raw):
        end = min(at + CHUNK, len(raw))
        while end < len(raw):
            gaps = np.flatnonzero(_SPACE[raw[end : end + CHUNK]])
            if len(gaps):
                end += int(gaps[0])
                break
            end = min(end + CHUNK, len(raw))
        parts.append(_word_hashes(raw[at:end]))
        at = end
    return np.concatenate(parts)


def shingle_set(text: bytes, width: int) -> np.ndarray:
    """Sorted distinct hashes of the ``width``-word shingles of a text.

    Fewer words make one shingle of the whole sequence; no words make an empty set.
    """
    w = words(text)
    if not len(w):
        return w
    n = max(1, len(w) - width + 1)
    acc = np.full(n, np.uint64(min(width, len(w))))
    for k in range(min(width, len(w))):
        acc = mix(acc * _MUL + w[k : k + n])
    acc.sort()
    return acc[np.concatenate([[True], acc[1:] != acc[:-1]])]
