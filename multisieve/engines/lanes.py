"""Cutting rows into lanes of similar length, which sequential matchers walk in lockstep."""

from __future__ import annotations

import numpy as np

LANE = 2048


class Lanes:
    """Lanes of at most ``own`` bytes of one row, each with ``warm`` bytes of the row before
    it and ``after`` bytes behind it, longest first."""

    def __init__(self, offs: np.ndarray, warm: int, after: int = 0, own: int = LANE):
        size = np.diff(offs)
        pieces = -(-size // own)
        self.row = np.repeat(np.arange(len(size)), pieces)
        nth = np.arange(len(self.row)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        self.own_start = offs[self.row] + nth * own
        self.own_stop = np.minimum(self.own_start + own, offs[self.row + 1])
        self.start = np.maximum(offs[self.row], self.own_start - warm)
        self.stop = np.minimum(self.own_stop + after, offs[self.row + 1])
        order = np.argsort(-(self.stop - self.start), kind="stable")
        for name in ("row", "own_start", "own_stop", "start", "stop"):
            setattr(self, name, getattr(self, name)[order])
        self.length = self.stop - self.start

    def steps(self):
        """(step, number of lanes still alive)."""
        if len(self.length):
            alive = len(self.length)
            for t in range(int(self.length[0])):
                while alive and self.length[alive - 1] <= t:
                    alive -= 1
                yield t, alive


def gathered(found: list[tuple], offs: np.ndarray):
    """Sorted (row, start in row, entry) of collected (row, absolute start, entry) pieces."""
    if not found:
        none = np.zeros(0, dtype=np.int64)
        return none, none, none
    row, start, entry = (np.concatenate(x) for x in zip(*found, strict=True))
    start = start - offs[row]
    order = np.lexsort((entry, start, row))
    return row[order], start[order], entry[order]
