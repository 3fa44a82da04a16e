"""Configuration linear program over a histogram of piece lengths.

A configuration is a multiset of lengths that fits one sequence. The covering program asks
for the least total amount of configurations that cover the supply of every length. It is
solved by multiplicative weights: each length has a weight that falls exponentially with
the share of its supply already covered, and a knapsack dynamic program prices
configurations under the weights. Each length in turn, longest first, is completed along
the program's table to a configuration of nearly the best price that one with this length
can have (a length whose best configuration is worth less than others still has to be
covered, which lifts its dual price to theirs). Equally good completions are drawn by
supply, so that the supply of all lengths shrinks alike. Prices also give dual solutions,
whose value no packing can beat.

The amounts found are multiples of ``1 / GRAIN``. They are rounded to whole sequences
within the supply, and what rounding leaves over is solved again in whole sequences. Only
crumbs that no configuration near the best price holds any more go best-fit into open
rooms and new sequences, by counts, not item by item; the shortest pieces are held back for
the rooms beside them.
"""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass

import numpy as np

GRAIN = 2
LEAN, SHARPNESS = 1.6, 0.3  # a length starts with the weight (length / capacity) ** LEAN
NEAR, WIDER, WIDEST = 0.0005, 1.6, 0.03  # how far below the best price a configuration may be, by round
SPREAD, POWER = 0.125, 2.0  # part of that within which completions count as equally good; draws favour longer pieces
PART = 8  # a step takes this part of what the supply allows
RESERVE = 0.02  # share of the tokens, the shortest pieces, that waits for the rooms beside crumbs


@dataclass(frozen=True)
class Plan:
    """Groups of equal sequences, and what the program says about them."""

    groups: list[tuple[tuple, int]]  # (((length, count), ...), times), together exactly the histogram
    program_value: float  # sequences of the fractional solution, crumbs by their tokens
    dual_bound: float  # no packing has fewer sequences
    configured: float  # share of the tokens that lies in rounded configurations
    configurations: int

    @property
    def sequences(self) -> int:
        return sum(times for _, times in self.groups)


def knapsack(values: np.ndarray, lengths: np.ndarray, capacity: int) -> np.ndarray:
    """Largest total value that fits each room from 0 to ``capacity``; lengths rise and may repeat."""
    best = np.zeros(capacity + 1)
    fits = np.searchsorted(lengths, np.arange(capacity + 1), side="right")
    for room in range(1, capacity + 1):
        best[room] = best[room - 1]
        if n := fits[room]:
            best[room] = max(best[room], (values[:n] + best[room - lengths[:n]]).max())
    return best


def complete(first: int, best: np.ndarray, values: np.ndarray, lengths: np.ndarray, supply: np.ndarray, slack: float, rng) -> dict[int, int]:
    """A configuration that holds length ``first``, filled up along the table of ``knapsack``.

    Steps within ``slack`` of the best one are drawn by supply, which is never exceeded.
    """
    found = {first: 1}
    room = len(best) - 1 - int(lengths[first])
    while n := int(np.searchsorted(lengths, room, side="right")):
        stock = supply[:n].astype(float)
        for k, c in found.items():
            if k < n:
                stock[k] -= c
        gains = np.where(stock >= 1, values[:n] + best[room - lengths[:n]], -1.0)
        if (top := gains.max()) <= 0:
            break
        chance = np.cumsum(np.where(gains >= top - slack, stock * lengths[:n] ** POWER, 0.0))
        k = int(np.searchsorted(chance, rng.random() * chance[-1], side="right"))
        found[k] = found.get(k, 0) + 1
        room -= int(lengths[k])
    return found


def solve(lengths: np.ndarray, supply: np.ndarray, capacity: int) -> tuple[list[tuple[tuple, int]], np.ndarray, float]:
    """Configurations with their times, the supply they leave, and the best dual value.

    A configuration is a tuple of (index of a length, count).
    """
    rng = np.random.default_rng(1)
    found: list[tuple[tuple, int]] = []
    left, near, bound = supply.copy(), NEAR, 0.0
    while near < WIDEST and left.any():
        alive = np.flatnonzero(left)
        size, whole, stock = lengths[alive], supply[alive], left[alive]
        covered = 1 - stock / whole
        values = (size / capacity) ** LEAN * np.exp(-SHARPNESS * (covered - np.average(covered, weights=size * whole)))
        best = knapsack(values, size, capacity)
        bound = max(bound, float(whole @ values) / best[capacity])
        for k in range(len(alive) - 1, -1, -1):
            while stock[k]:
                config = complete(k, best, values, size, stock, SPREAD * near * best[capacity], rng)
                if sum(values[i] * c for i, c in config.items()) < (1 - near) * (values[k] + best[capacity - size[k]]):
                    break
                times = -(-min(int(stock[i]) // c for i, c in config.items()) // PART)
                for i, c in config.items():
                    stock[i] -= times * c
                found.append((tuple(sorted((int(alive[i]), c) for i, c in config.items())), times))
        left[alive] = stock
        near *= WIDER
    return found, left, bound


class Bins:
    """Groups of equal sequences, found by their free room."""

    def __init__(self, capacity: int):
        self.capacity = capacity
        self.by_room: list[list[tuple[tuple, int]]] = [[] for _ in range(capacity + 1)]

    def add(self, content: tuple, room: int, times: int) -> None:
        if times:
            self.by_room[room].append((content, times))

    def best_fit(self, length: int, count: int) -> None:
        """Put ``count`` pieces of one length into the tightest rooms, then into new sequences."""
        room = length
        while count and room <= self.capacity:
            while count and self.by_room[room]:
                content, times = self.by_room[room].pop()
                count = self._fill(content, room, times, length, count)
            room += 1
        if count:
            each = self.capacity // length
            self._fill((), self.capacity, -(-count // each), length, count)

    def _fill(self, content: tuple, room: int, times: int, length: int, count: int) -> int:
        each = room // length
        full = min(times, count // each)
        self.add((*content, (length, each)), room - each * length, full)
        count, times = count - full * each, times - full
        if count and times and count < each:
            self.add((*content, (length, count)), room - count * length, 1)
            count, times = 0, times - 1
        self.add(content, room, times)
        return count

    def groups(self) -> list[tuple[tuple, int]]:
        return [g for room in self.by_room for g in room]


def plan(histogram: dict[int, int], capacity: int) -> Plan:
    """Sequences for exactly the pieces of ``histogram`` (length -> count, lengths up to ``capacity``)."""
    lengths = np.array(sorted(x for x, n in histogram.items() if n), dtype=np.int64)
    left = np.array([histogram[int(x)] for x in lengths], dtype=np.int64)
    tokens = int(lengths @ left)
    bins = Bins(capacity)
    rounded: dict[tuple, int] = defaultdict(int)
    kept = np.where(np.cumsum(lengths * left) <= RESERVE * tokens, left, 0)
    left -= kept
    fraction, spare, bound = solve(lengths, GRAIN * left, capacity) if tokens else ([], left, 0.0)
    value = (sum(times for _, times in fraction) + float(lengths @ spare) / capacity) / GRAIN + float(lengths @ kept) / capacity
    full = float(knapsack(lengths / capacity, lengths, capacity)[-1]) if tokens else 1.0
    amounts: dict[tuple, int] = defaultdict(int)
    for config, times in fraction:
        amounts[config] += times
    for config, times in sorted(amounts.items(), key=lambda x: (-x[1], x[0])):
        whole = min([-(-times // GRAIN), *(int(left[k]) // c for k, c in config)])
        if whole:
            rounded[config] += whole
            for k, c in config:
                left[k] -= c * whole
    some = np.flatnonzero(left)
    again, left[some], _ = solve(lengths[some], left[some], capacity)
    for config, times in again:
        rounded[tuple((int(some[k]), c) for k, c in config)] += times
    left += kept
    for config, times in rounded.items():
        content = tuple((int(lengths[k]), c) for k, c in reversed(config))
        bins.add(content, capacity - sum(size * c for size, c in content), times)
    crumbs = int(lengths @ left)
    for k in range(len(lengths) - 1, -1, -1):
        if left[k]:
            bins.best_fit(int(lengths[k]), int(left[k]))
    return Plan(bins.groups(), value, max(bound / GRAIN, tokens / capacity / full), 1 - crumbs / tokens if tokens else 1.0, len(rounded))
