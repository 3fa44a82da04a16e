"""Length tiers, and the choice of fragment and tail offsets within each tier."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from multisieve.patterns import PatternSet
from multisieve.plans.bitmap import WindowBitmap


@dataclass(frozen=True)
class TierSpec:
    """Shortest lengths of the tiers, rising; the last tier is open."""

    edges: tuple[int, ...] = (1, 2, 4, 8)

    def __post_init__(self):
        if not self.edges or self.edges[0] != 1 or any(a >= b for a, b in zip(self.edges, self.edges[1:], strict=False)):
            raise ValueError("tier edges must rise from 1")

    @classmethod
    def powers_of_two(cls, n: int = 4) -> TierSpec:
        return cls(tuple(1 << k for k in range(n)))

    def assign(self, lengths: np.ndarray) -> np.ndarray:
        return np.searchsorted(np.array(self.edges), lengths, side="right") - 1


@dataclass
class Tier:
    shortest: int
    members: np.ndarray
    offset: int = 0
    bitmap: WindowBitmap | None = None
    tails: list[tuple[int, WindowBitmap]] = field(default_factory=list)


def _fragments(patterns: PatternSet, members: np.ndarray, offset: int, width: int) -> list[tuple[bytes, bool]]:
    return [(patterns.raw[e][offset : offset + width], bool(patterns.nocase[e])) for e in members]


def choose_offset(
    patterns: PatternSet, tier: Tier, shared: WindowBitmap, rule: str, traffic: np.ndarray | None
) -> tuple[int, WindowBitmap]:
    """Fragment offset of a tier and its bitmap, by the rule of the plan.

    ``first`` takes offset 0, ``min_bits`` the offset that adds the fewest bits to the
    shared bitmap, ``min_traffic`` the one whose new bits the sampled text hits least.
    Ties go to even offsets, which leave room for one more tail, then to smaller ones.
    """
    best = None
    for offset in range(max(1, tier.shortest - shared.width + 1)) if rule != "first" else (0,):
        own = WindowBitmap.from_fragments(_fragments(patterns, tier.members, offset, shared.width), shared.width)
        fresh = own.table & ~shared.table & 1
        cost = float(traffic[fresh > 0].sum()) if rule == "min_traffic" and traffic is not None else float(fresh.sum())
        key = (cost, offset % 2, offset)
        if best is None or key < best[0]:
            best = (key, offset, own)
    return best[1], best[2]


def choose_tails(patterns: PatternSet, tier: Tier, width: int, count: int, rule: str) -> list[tuple[int, WindowBitmap]]:
    """Two-byte fragments clear of the window and of each other, inside the shortest pattern."""
    taken = set(range(tier.offset, tier.offset + width))
    found: list[tuple[int, WindowBitmap]] = []
    options = [o for o in range(tier.shortest - 1) if not taken & {o, o + 1}]
    maps = {o: WindowBitmap.from_fragments(_fragments(patterns, tier.members, o, 2), 2) for o in options}
    while len(found) < count and options:
        o = min(options, key=(lambda x: (maps[x].bits, x)) if rule == "greedy_bits" else (lambda x: x))
        found.append((o, maps[o]))
        options = [x for x in options if abs(x - o) > 1]
    return found
