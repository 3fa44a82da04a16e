"""Feed-forward Bloom hybrid: an inexact pass over long patterns, exact matching on what is left.

Pass one hashes every window of the text against a Bloom filter of the long patterns'
prefixes. Windows that pass are flagged, and their bits are fed forward into a second
filter that tells which patterns can occur at all. Pass two runs an automaton of those
patterns over the flagged rows and one of the short patterns over all rows.
"""

from __future__ import annotations

import numpy as np

from multisieve.engines.automaton import Automaton
from multisieve.patterns import FOLD, PatternSet

_BASE = 0x100000001B3
_SEEDS = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB], dtype=np.uint64)


def _powers(n: int) -> np.ndarray:
    factors = np.full(n, _BASE, dtype=np.uint64)
    factors[0] = 1
    return np.cumprod(factors, dtype=np.uint64)


class FeedForwardBloom:
    kind = "bloom"

    def __init__(self, patterns: PatternSet, window: int = 32, bits: int = 8 << 20, k: int = 4, min_long: int = 32):
        if window > min_long:
            raise ValueError("the window must fit the shortest long pattern")
        self.patterns, self.window, self.bits, self.k = patterns, window, bits, k
        self.long = np.flatnonzero(patterns.lengths >= min_long)
        self.filter = np.zeros(bits, dtype=np.uint8)
        folded = [np.frombuffer(patterns.raw[e][:window], dtype=np.uint8) for e in self.long]
        weights = _powers(window)[::-1]
        plain = np.array([(FOLD[x].astype(np.uint64) * weights).sum(dtype=np.uint64) for x in folded], dtype=np.uint64)
        self.entry_bits = self._places(plain)
        self.filter[self.entry_bits.ravel()] = 1
        self.short = patterns.only(patterns.lengths < min_long)

    @classmethod
    def build(cls, patterns, **options) -> FeedForwardBloom:
        return cls(patterns if isinstance(patterns, PatternSet) else PatternSet.of(patterns), **options)

    def footprint(self) -> dict[str, int]:
        return {"filter": self.bits // 8, "automaton": sum(Automaton(self.short).footprint().values())}

    def _places(self, hashes: np.ndarray) -> np.ndarray:
        mixed = (hashes[:, None] ^ (hashes[:, None] >> np.uint64(29))) * _SEEDS[None, : self.k]
        return ((mixed >> np.uint64(24)) % np.uint64(self.bits)).astype(np.int64)

    def _rolling(self, text: np.ndarray) -> np.ndarray:
        """Hash of each full window of a byte vector, by prefix sums modulo 2^64."""
        n = len(text) - self.window + 1
        if n <= 0:
            return np.zeros(0, dtype=np.uint64)
        weights = _powers(self.window)[::-1]
        out = np.zeros(n, dtype=np.uint64)
        wide = FOLD[text].astype(np.uint64)
        for j in range(self.window):
            out += wide[j : j + n] * weights[j]
        return out

    def flags(self, buf: np.ndarray, offs: np.ndarray, block: int = 1 << 20) -> tuple[np.ndarray, np.ndarray]:
        """(absolute positions whose window passes, their filter places)."""
        at, places = [], []
        first, n = int(offs[0]), int(offs[-1])
        for a in range(first, n if len(self.long) else first, block):
            hashes = self._rolling(buf[a : min(n, a + block + self.window - 1)])
            live = np.arange(len(hashes))
            for seed in _SEEDS[: self.k]:
                h = hashes[live]
                live = live[self.filter[(((h ^ (h >> np.uint64(29))) * seed) >> np.uint64(24)) % np.uint64(self.bits)] > 0]
            at.append(live + a)
            places.append(self._places(hashes[live]))
        if not at:
            return np.zeros(0, dtype=np.int64), np.zeros((0, self.k), dtype=np.int64)
        at, places = np.concatenate(at), np.concatenate(places)
        row = np.searchsorted(offs, at, side="right") - 1
        inside = at + self.window <= offs[row + 1]
        return at[inside], places[inside]

    def possible(self, places: np.ndarray) -> np.ndarray:
        """Long entries all of whose bits were fed forward."""
        second = np.zeros(self.bits, dtype=bool)
        second[places.ravel()] = True
        return self.long[second[self.entry_bits].all(axis=1)] if len(self.long) else self.long

    def second_pass(self, entries: np.ndarray) -> Automaton:
        keep = np.zeros(len(self.patterns), dtype=bool)
        keep[entries] = True
        return Automaton(self.patterns.only(keep))

    def scan(self, buf: np.ndarray, offs: np.ndarray, stats: dict | None = None):
        """Both passes over one batch; results are in entries of ``patterns``."""
        at, places = self.flags(buf, offs)
        flagged = np.unique(np.searchsorted(offs, at, side="right") - 1)
        parts = [_renumbered(Automaton(self.short).scan(buf, offs), self.short, self.patterns)]
        if len(flagged):
            exact = self.second_pass(self.possible(places))
            pieces = [buf[offs[r] : offs[r + 1]] for r in flagged]
            sub = np.concatenate([[0], np.cumsum([len(x) for x in pieces])]).astype(np.int64)
            row, start, entry = _renumbered(exact.scan(np.concatenate(pieces), sub), exact.patterns, self.patterns)
            parts.append((flagged[row], start, entry))
        row, start, entry = (np.concatenate(x) for x in zip(*parts, strict=True))
        order = np.lexsort((entry, start, row))
        return row[order], start[order], entry[order]


def _renumbered(found, mine: PatternSet, whole: PatternSet):
    place = {e: k for k, e in enumerate(whole.entries)}
    table = np.array([place[e] for e in mine.entries], dtype=np.int64)
    row, start, entry = found
    return row, start, table[entry] if len(entry) else entry
