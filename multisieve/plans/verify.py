"""Verify tables: exact comparison of survivors, with a second sieve for crowded buckets."""

from __future__ import annotations

import numpy as np

from multisieve.patterns import FOLD, PatternSet
from multisieve.plans.bitmap import gather, where

_MIX = np.uint64(0x9E3779B97F4A7C15)


def keys_at(text: np.ndarray, starts: np.ndarray, size: int) -> np.ndarray:
    """The ``size`` (at most eight) bytes from each start as one number; the text is padded by eight bytes."""
    words = np.ndarray((len(text) - 7,), dtype="<u8", buffer=text, strides=(1,))
    return words[starts] & np.uint64((1 << 8 * size) - 1)


def keys_of(strings: list[bytes], size: int) -> np.ndarray:
    """Keys of the first ``size`` bytes of strings that have as many."""
    return np.frombuffer(b"".join(s[:size].ljust(8, b"\0") for s in strings), dtype="<u8").astype(np.uint64)


class Gate:
    """One bit for each hash value that some key has: most absent keys end here."""

    def __init__(self, keys: np.ndarray):
        size = int(np.clip(np.ceil(np.log2(max(1, 8 * len(keys)))), 16, 24))
        self.shift, self.kind = np.uint64(64 - size), np.uint16 if size == 16 else np.uint32
        self.table = np.zeros(1 << size, dtype=bool)
        self.table[(keys * _MIX) >> self.shift] = True
        self.bits = self.table.view(np.uint8)

    def passing(self, keys: np.ndarray) -> np.ndarray:
        """Positions of the keys that may be present."""
        return where(gather(self.bits, ((keys * _MIX) >> self.shift).astype(self.kind)))

    @property
    def nbytes(self) -> int:
        return len(self.table) // 8


class Lookup:
    """64-bit key -> range of entries: sorted keys, or slots of a sparse hash table."""

    def __init__(self, keys: np.ndarray, entries: np.ndarray, layout: str = "sorted", load: float = 0.1):
        self.layout = layout
        if layout == "hash":
            self.shift = np.uint64(64 - max(1, int(np.ceil(np.log2(max(2, len(keys) / load))))))
            slot = (keys * _MIX) >> self.shift
            order = np.lexsort((keys, slot))
            self.slots = np.searchsorted(slot[order], np.arange((1 << (64 - int(self.shift))) + 1, dtype=np.uint64)).astype(np.int32)
        else:
            order = np.argsort(keys, kind="stable")
        self.flat, self.flat_keys = entries[order], keys[order]
        self.keys, first = np.unique(self.flat_keys, return_index=True)
        self.starts = np.append(first, len(self.flat))
        self.gate = Gate(self.keys)

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Start and stop in ``flat`` for each key (a hash slot may hold other keys too)."""
        if not len(self.keys):
            zero = np.zeros(len(keys), dtype=np.int64)
            return zero, zero
        if self.layout == "hash":
            slot = ((keys * _MIX) >> self.shift).astype(np.int64)
            return self.slots[slot].astype(np.int64), self.slots[slot + 1].astype(np.int64)
        at = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
        hit = self.keys[at] == keys
        return np.where(hit, self.starts[at], 0), np.where(hit, self.starts[at + 1], 0)

    @property
    def bucket_sizes(self) -> np.ndarray:
        return np.diff(self.slots) if self.layout == "hash" else np.diff(self.starts)

    @property
    def nbytes(self) -> int:
        table = self.slots.nbytes if self.layout == "hash" else self.keys.nbytes + self.starts.nbytes
        return table + self.flat.nbytes + self.gate.nbytes


def rest_key(bucket: np.ndarray, rest: np.ndarray, size: int) -> np.ndarray:
    """A bucket and the first ``size`` bytes behind its key as one number."""
    return (bucket.astype(np.uint64) * _MIX ^ rest if size else bucket.astype(np.uint64)) * _MIX


class BucketMarks:
    """A window bitmap for each crowded bucket and sub-tier, probed together.

    An entry's bits are the sub-tiers that have a string with these two bytes in this bucket.
    Few buckets have their tables one after another. Beyond ``DIRECT`` the pairs of bucket and
    window share a table by hash: none is lost, and a few pass that no string has.
    """

    DIRECT = 64

    def __init__(self, buckets: np.ndarray, windows: np.ndarray, bits: np.ndarray, count: int):
        self.shift = None
        size = count << 16
        if count > self.DIRECT:
            power = int(np.clip(np.ceil(np.log2(16 * len(buckets))), 22, 26))
            self.shift, size = np.uint64(64 - power), 1 << power
        self.table = np.zeros(size, dtype=np.uint8)
        np.bitwise_or.at(self.table, self._places(buckets, windows), bits.astype(np.uint8))
        self.sub_tiers = int(np.bitwise_or.reduce(bits, initial=0)).bit_count()

    def _places(self, buckets: np.ndarray, windows: np.ndarray) -> np.ndarray:
        place = buckets.astype(np.uint64) << np.uint64(16) | windows
        return (place if self.shift is None else place * _MIX >> self.shift).astype(np.uint32)

    def probe(self, buckets: np.ndarray, windows: np.ndarray) -> np.ndarray:
        return gather(self.table, self._places(buckets, windows))

    @property
    def nbytes(self) -> int:
        return len(self.table) * self.sub_tiers // 8


class SubSieve:
    """Second stage for the crowded buckets of one tier.

    Entries are tiered again by what remains behind the key: nothing, 1, 2-3, 4-7, 8 or
    more bytes. Each bucket has its own bitmaps over the first two bytes of the remainder and,
    for longer sub-tiers, over two later pairs; what passes is looked up by bucket and the
    first bytes of the remainder.
    """

    EDGES = (0, 1, 2, 4, 8)
    OFFSETS = (0, 2, 6)

    def __init__(self, patterns: PatternSet, entries: np.ndarray, buckets: np.ndarray, key_len: int, folded: list[bytes]):
        self.key_len = key_len
        which = np.searchsorted(np.array(self.EDGES), patterns.lengths[entries] - key_len, side="right") - 1
        shortest, rest = np.array(self.EDGES)[which], keys_of([folded[e][key_len : key_len + 8] for e in entries], 8)
        self.parts = []
        for k, size in enumerate(self.EDGES):
            mine = where(which == k)
            if len(mine):
                keys = rest_key(buckets[mine], _leading(rest[mine], size), size)
                self.parts.append((size, np.uint8(1 << k), Lookup(keys, entries[mine])))
        self.marks = []
        for offset in self.OFFSETS:
            mine = where(shortest >= offset + 2)
            if len(mine):
                self.marks.append((offset, BucketMarks(buckets[mine], _pair_at(rest[mine], offset), 1 << which[mine], int(buckets.max()) + 1)))

    def candidates(self, source: np.ndarray, starts: np.ndarray, buckets: np.ndarray, budget: int):
        """Yield (starts, entries) pairs that agree on the first bytes behind their bucket's key."""
        rest = keys_at(source, np.minimum(starts + self.key_len, len(source) - 8), 8)
        ahead = self.marks[0][1].probe(buckets, _pair_at(rest, 0)) if self.marks else None
        for size, bit, lookup in self.parts:
            live = where(ahead & bit) if size >= 2 else np.arange(len(starts))
            for offset, marks in self.marks[1:]:
                if offset + 2 <= size:
                    live = live[where(marks.probe(buckets[live], _pair_at(rest[live], offset)) & bit)]
            key = rest_key(buckets[live], _leading(rest[live], size), size)
            some = lookup.gate.passing(key)
            lo, hi = lookup.find(key[some])
            yield from _pairs(starts[live[some]], lo, hi, lookup.flat, budget)

    @property
    def nbytes(self) -> int:
        return sum(x.nbytes for *_, x in self.parts) + sum(x.nbytes for _, x in self.marks)


def _leading(rest: np.ndarray, size: int) -> np.ndarray:
    return rest & np.uint64((1 << 8 * size) - 1)


def _pair_at(rest: np.ndarray, offset: int) -> np.ndarray:
    return rest >> np.uint64(8 * offset) & np.uint64(0xFFFF)


class VerifyTable:
    """Exact lookup for one tier, keyed by the bytes of its shortest pattern (at most eight)."""

    def __init__(self, patterns: PatternSet, members: np.ndarray, shortest: int, *, layout: str, load: float, two_stage: bool, crowd: int):
        self.key_len = min(8, shortest)
        self.folding = bool(patterns.nocase.any())
        # Bytes that equal keys prove equal: none where letters are folded or a slot may hold other keys.
        self.settled = 0 if self.folding or layout == "hash" else self.key_len
        folded = [r.translate(FOLD.tobytes()) for r in patterns.raw] if self.folding else patterns.raw
        keys = keys_of([folded[e] for e in members], self.key_len)
        self.sub, self.crowded = None, np.zeros(0, dtype=np.uint64)
        if two_stage and len(keys):
            values, place, counts = np.unique(keys, return_inverse=True, return_counts=True)
            full = counts > crowd
            if full.any():
                self.crowded = values[full]
                self.crowds = Gate(self.crowded)
                inside = full[place]
                bucket = np.searchsorted(self.crowded, keys[inside])
                self.sub = SubSieve(patterns, members[inside], bucket, self.key_len, folded)
                members, keys = members[~inside], keys[~inside]
        self.lookup = Lookup(keys, members, layout, load)

    def candidates(self, buf: np.ndarray, folded: np.ndarray, starts: np.ndarray, budget: int):
        """Yield (starts, entries) pairs that share the key, in bounded pieces."""
        if not len(starts):
            return
        source = folded if self.folding else buf
        keys = keys_at(source, starts, self.key_len)
        some = self.lookup.gate.passing(keys)
        lo, hi = self.lookup.find(np.take(keys, some))
        yield from _pairs(np.take(starts, some), lo, hi, self.lookup.flat, budget)
        if self.sub is None:
            return
        some = self.crowds.passing(keys)
        own = np.take(keys, some)
        bucket = np.minimum(np.searchsorted(self.crowded, own), len(self.crowded) - 1)
        real = where(self.crowded[bucket] == own)
        yield from self.sub.candidates(source, np.take(starts, np.take(some, real)), np.take(bucket, real), budget)


def _pairs(who: np.ndarray, lo: np.ndarray, hi: np.ndarray, flat: np.ndarray, budget: int):
    count = hi - lo
    live = count > 0
    who, lo, count = who[live], lo[live], count[live]
    ends = np.cumsum(count)
    at = 0
    while at < len(who):
        base = ends[at - 1] if at else 0
        stop = max(at + 1, int(np.searchsorted(ends, base + budget, side="right")))
        n = count[at:stop]
        left = np.repeat(who[at:stop], n)
        offset = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        yield left, flat[np.repeat(lo[at:stop], n) + offset]
        at = stop


def compare(patterns: PatternSet, buf: np.ndarray, folded: np.ndarray, starts: np.ndarray, room: np.ndarray, entries: np.ndarray, settled: int = 0) -> np.ndarray:
    """Whether entry k occurs at starts[k] within ``room[k]`` bytes; whole strings are compared.

    The first ``settled`` bytes are known to be equal.
    """
    length = np.take(patterns.lengths, entries)
    ok = length <= room
    live = where(ok & (length > settled))
    done, width = settled, 8
    blob_last = len(patterns.blob) - 1
    while len(live):
        k = live
        step = done + np.arange(min(width, int(length[k].max()) - done))
        inside = step[None, :] < length[k][:, None]
        at = np.minimum(starts[k][:, None] + step, len(buf) - 1)
        text = buf[at] if folded is buf else np.where(patterns.nocase[entries[k]][:, None], folded[at], buf[at])
        want = patterns.blob[np.minimum(patterns.starts[entries[k]][:, None] + step, blob_last)]
        same = ((text == want) | ~inside).all(axis=1)
        ok[k[~same]] = False
        done += len(step)
        live = k[same & (length[k] > done)]
        width = max(8, min(4 * width, 1 << 22 >> max(0, len(live) - 1).bit_length()))
    return ok
