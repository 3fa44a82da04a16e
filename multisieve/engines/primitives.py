"""Single-structure kernels for the comparison of probing primitives."""

from __future__ import annotations

import numpy as np

from multisieve.engines.bloom import _powers
from multisieve.engines.lanes import Lanes
from multisieve.plans.bitmap import WindowBitmap, windows_of


def bitmap_probe(buf: np.ndarray, bitmap: WindowBitmap) -> int:
    """Windows that pass one bitmap; every probe is independent."""
    padded = np.concatenate([buf, np.zeros(bitmap.width, np.uint8)])
    return int(bitmap.probe(windows_of(padded, len(buf), bitmap.width)).sum())


def two_bit_probe(buf: np.ndarray, table: np.ndarray) -> int:
    """Same walk over a table of two-bit entries (16 KB packed)."""
    padded = np.concatenate([buf, np.zeros(2, np.uint8)])
    return int((np.take(table, windows_of(padded, len(buf), 2)) & 1).sum())


def skip_walk(buf: np.ndarray, skip: np.ndarray, lanes: int = 4096) -> int:
    """Reads of a walk that jumps by each entry's skip value; each read waits for the last."""
    size = max(2, -(-len(buf) // lanes))
    pos = np.arange(0, len(buf), size)
    stop = np.minimum(pos + size, len(buf) - 1)
    reads = 0
    live = np.flatnonzero(pos < stop)
    while len(live):
        p = pos[live]
        reads += len(live)
        pos[live] = p + 1 + skip[buf[p].astype(np.int64) << 8 | buf[p + 1]]
        live = live[pos[live] < stop[live]]
    return reads


def bloom_probe(buf: np.ndarray, table: np.ndarray, window: int = 8, hashes: int = 2) -> int:
    """Windows that pass a small Bloom filter of ``hashes`` rolling hashes."""
    n = len(buf) - window + 1
    if n <= 0:
        return 0
    rolled = np.zeros(n, dtype=np.uint64)
    wide = buf.astype(np.uint64)
    for j, w in enumerate(_powers(window)[::-1]):
        rolled += wide[j : j + n] * w
    ok = np.ones(n, dtype=bool)
    for k in range(hashes):
        ok &= table[((rolled >> np.uint64(13 * k + 7)) % np.uint64(len(table))).astype(np.int64)] > 0
    return int(ok.sum())


def transition_walk(buf: np.ndarray, table: np.ndarray, states: int) -> int:
    """Visits of states other than the root in a walk of a full transition table, one read a byte."""
    lanes = Lanes(np.array([0, len(buf)]), 0)
    state = np.zeros(len(lanes.row), dtype=np.int64)
    seen = 0
    for t, alive in lanes.steps():
        state[:alive] = table[state[:alive] << 8 | buf[lanes.start[:alive] + t]]
        seen += int(np.count_nonzero(state[:alive]))
    return seen
