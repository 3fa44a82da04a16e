"""The compiled layered sieve and its whole-batch kernel."""

from __future__ import annotations

import hashlib
import json
import pickle
from collections.abc import Iterable
from dataclasses import asdict, dataclass, field, replace
from functools import cached_property

import numpy as np
from pyspark.sql import DataFrame

from multisieve.patterns import FOLD, PatternSet
from multisieve.plans.bitmap import WindowBitmap, gather, where, windows_of
from multisieve.plans.tiers import Tier, TierSpec, choose_offset, choose_tails
from multisieve.plans.verify import VerifyTable, compare


PADDING = 8  # zero bytes behind the text, for windows and keys of its last positions


@dataclass(frozen=True)
class SieveConfig:
    width: int = 2
    tiers: TierSpec = field(default_factory=TierSpec.powers_of_two)
    tails: tuple[int, ...] = (0, 0, 1, 3)
    offset_rule: str = "min_bits"  # first | min_bits | min_traffic
    tail_rule: str = "greedy_bits"  # greedy_bits | sequential
    order: str = "bits_asc"  # bits_asc | declared
    progressive: bool = True
    two_stage: bool = True
    crowd_threshold: int = 8
    table: str = "sorted"  # sorted | hash
    load: float = 0.1
    one_byte: str = "shared"  # shared | split
    block_bytes: int = 1 << 18
    pair_budget: int = 1 << 20

    def with_(self, **changes) -> SieveConfig:
        return replace(self, **changes)


class SievePlan:
    """Everything a scan needs, built on the driver and broadcast."""

    kind = "sieve"

    def __init__(self, patterns: PatternSet, config: SieveConfig, traffic: np.ndarray | None = None):
        self.patterns, self.config = patterns, config
        self.initial = WindowBitmap(config.width)
        self.tiers: list[Tier] = []
        self.tables: list[VerifyTable] = []
        self.folding = bool(patterns.nocase.any())
        self.single = None  # first-byte table of the one-byte patterns when they are split off
        which = config.tiers.assign(patterns.lengths)
        for k, shortest in enumerate(config.tiers.edges):
            members = np.flatnonzero(which == k)
            if not len(members):
                continue
            tier = Tier(shortest, members)
            if config.one_byte == "split" and shortest == 1 and patterns.lengths[members].max() == 1:
                self.single = np.zeros(256, dtype=np.uint8)
                for e in members:
                    raw = patterns.raw[e]
                    self.single[[raw[0], *([raw[0] ^ 32] if patterns.nocase[e] and raw.isalpha() else [])]] = 1
                tier.bitmap = None
            else:
                tier.offset, tier.bitmap = choose_offset(patterns, tier, self.initial, config.offset_rule, traffic)
                self.initial.table |= tier.bitmap.table
                wanted = config.tails[k] if k < len(config.tails) else config.tails[-1]
                if config.progressive and wanted:
                    tier.tails = choose_tails(patterns, tier, config.width, wanted, config.tail_rule)
                    if config.order == "bits_asc":
                        tier.tails.sort(key=lambda x: (x[1].bits, x[0]))
            self.tiers.append(tier)
            self.tables.append(
                VerifyTable(
                    patterns, members, shortest, layout=config.table, load=config.load, two_stage=config.two_stage, crowd=config.crowd_threshold
                )
            )

    @classmethod
    def compile(cls, patterns: DataFrame | Iterable | PatternSet, config: SieveConfig | None = None, traffic: np.ndarray | None = None) -> SievePlan:
        given = patterns if isinstance(patterns, PatternSet) else PatternSet.of(patterns)
        return cls(given, config or SieveConfig(), traffic)

    # ---- scanning -------------------------------------------------------------------

    def scan(self, buf: np.ndarray, offs: np.ndarray, stats: dict | None = None):
        """(row, start in row, entry) of every match in rows buf[offs[r]:offs[r+1]].

        Windows may straddle row borders; the room check of the comparison drops what
        would cross one.
        """
        found = []
        n = int(offs[-1])
        first = int(offs[0])
        if n > first and len(self.patterns):
            padded = np.concatenate([buf[:n], np.zeros(PADDING, np.uint8)])
            folded = FOLD[padded] if self.folding else padded
            for at in range(first, n, self.config.block_bytes):
                found += self._block(padded, folded, offs, at, min(n, at + self.config.block_bytes), n, stats)
        if not found:
            none = np.zeros(0, dtype=np.int64)
            return none, none, none
        row, start, entry = (np.concatenate(x) for x in zip(*found, strict=True))
        order = np.lexsort((entry, start, row))
        return row[order], start[order], entry[order]

    @cached_property
    def gates(self) -> tuple[np.ndarray, list[int]]:
        """A byte or more for each window, whose bits are the tiers that may begin there, and the tiers' bits."""
        kinds = (np.uint8, np.uint16, np.uint32, np.uint64)
        table = np.zeros(len(self.initial.table), dtype=next(k for k in kinds if 8 * np.dtype(k).itemsize >= len(self.tiers) or k is np.uint64))
        bits = [1 << min(k, 63) for k in range(len(self.tiers))]
        for tier, bit in zip(self.tiers, bits, strict=True):
            if tier.bitmap is not None:
                own = tier.bitmap.table if self.config.progressive else self.initial.table
                table |= (own > 0).astype(table.dtype) * table.dtype.type(bit)
        return table, bits

    def _block(self, buf, folded, offs, at, stop, n, stats):
        """Matches whose windows begin in ``at`` to ``stop``, as pieces of (row, start in row, entry)."""
        width, first = self.config.width, int(offs[0])
        lo = max(first, at - max((t.offset for t in self.tiers), default=0))
        hi = min(n, stop + max((o for t in self.tiers for o, _ in t.tails), default=0))
        pairs = windows_of(buf[lo : hi + 1], hi - lo, 2)
        windows = pairs[at - lo : stop - lo] if width == 2 else windows_of(buf[at : stop + width - 1], stop - at, width)
        table, bits = self.gates
        marks = gather(table, windows)
        alive = where(marks)
        dense = 2 * len(alive) > len(marks)
        own = None if dense or len(self.tiers) == 1 else np.take(marks, alive)
        out = []
        tally = {"windows": stop - at, "pass_init": len(alive), "pass_tier": 0, "pass_tail": 0, "verify": 0, "hits": 0, "matches": 0}
        for tier, verify, bit in zip(self.tiers, self.tables, bits, strict=True):
            if tier.bitmap is None:
                starts = where(gather(self.single, buf[at:stop])) + at
            else:
                bit = table.dtype.type(bit)
                starts = alive if len(self.tiers) == 1 else where(marks & bit) if dense else np.take(alive, where(own & bit))
                starts = starts + (at - tier.offset)
                if len(starts) and starts[0] < first:
                    starts = starts[np.searchsorted(starts, first) :]
            tally["pass_tier"] += len(starts)
            for offset, bitmap in tier.tails:
                seen = np.take(pairs, starts + (offset - lo), mode="clip")
                starts = np.take(starts, where(bitmap.probe(seen)))
            tally["pass_tail"] += len(starts)
            if not len(starts):
                continue
            if stats is not None:
                starts = starts[offs[np.searchsorted(offs, starts, side="right")] - starts >= tier.shortest]
                tally["verify"] += len(starts)
            hits = []
            for begin, entry in verify.candidates(buf, folded, starts, self.config.pair_budget):
                row = np.searchsorted(offs, begin, side="right") - 1
                ok = where(compare(self.patterns, buf, folded, begin, offs[row + 1] - begin, entry, verify.settled))
                row, begin, entry = np.take(row, ok), np.take(begin, ok), np.take(entry, ok)
                out.append((row, begin - offs[row], entry))
                tally["matches"] += len(ok)
                hits.append(begin)
            if stats is not None and hits:
                tally["hits"] += len(np.unique(np.concatenate(hits)))
        if stats is not None:
            for k, v in tally.items():
                stats[k] = stats.get(k, 0) + v
        return out

    # ---- description ----------------------------------------------------------------

    def describe(self) -> list[dict]:
        rows = [{"part": "initial", "shortest": 0, "offset": 0, "bits": self.initial.bits, "expected": self.initial.expected_pass(), "patterns": len(self.patterns)}]
        for tier in self.tiers:
            maps = [("tier", tier.offset, tier.bitmap)] if tier.bitmap else []
            for name, offset, b in maps + [("tail", o, b) for o, b in tier.tails]:
                rows.append({"part": name, "shortest": tier.shortest, "offset": offset, "bits": b.bits, "expected": b.expected_pass(), "patterns": len(tier.members)})
        return rows

    def footprint(self) -> dict[str, int]:
        """Bytes of each part, bitmaps in packed form."""
        size = lambda b: len(b.table) // 8
        return {
            "initial": size(self.initial),
            "progressive": sum(sum(size(b) for _, b in t.tails) + (size(t.bitmap) if t.bitmap else 32) for t in self.tiers),
            "tables": sum(t.lookup.nbytes + (t.sub.nbytes if t.sub else 0) for t in self.tables),
            "strings": len(self.patterns.blob) + self.patterns.starts.nbytes + self.patterns.pid_flat.nbytes,
        }

    def buckets(self) -> list[tuple[int, int, int, float]]:
        """(shortest, buckets, largest, mean ids) of each tier's table, crowded ones at full size."""
        out = []
        for tier in self.tiers:
            k = min(8, tier.shortest)
            keys = [self.patterns.raw[e][:k].translate(FOLD.tobytes() if self.folding else None) for e in tier.members]
            counts = np.unique(np.array(keys, dtype=object), return_counts=True)[1]
            out.append((tier.shortest, len(counts), int(counts.max()), float(counts.mean())))
        return out

    @cached_property
    def fingerprint(self) -> str:
        told = json.dumps(asdict(self.config), sort_keys=True, default=str)
        mark = hashlib.sha256(told.encode())
        for raw, nocase, pids in zip(self.patterns.raw, self.patterns.nocase, self.patterns.pids, strict=True):
            mark.update(repr((raw, bool(nocase), pids)).encode())
        return mark.hexdigest()

    def diff(self, old: SievePlan) -> dict[str, list[int]]:
        """Pattern ids that this plan adds to or drops from an older one."""
        mine, theirs = ({(r, bool(n), p) for r, n, ps in zip(x.patterns.raw, x.patterns.nocase, x.patterns.pids, strict=True) for p in ps} for x in (self, old))
        return {"added": sorted(p for *_, p in mine - theirs), "dropped": sorted(p for *_, p in theirs - mine)}

    def save(self, path: str) -> None:
        """Write the plan's inputs; loading compiles them again, which is linear in their number."""
        with open(path, "wb") as f:
            pickle.dump({"patterns": [(p, r, bool(n)) for r, n, ps in zip(self.patterns.raw, self.patterns.nocase, self.patterns.pids, strict=True) for p in ps], "config": self.config, "fingerprint": self.fingerprint}, f)

    @classmethod
    def load(cls, path: str) -> SievePlan:
        with open(path, "rb") as f:
            kept = pickle.load(f)
        plan = cls.compile(kept["patterns"], kept["config"])
        if plan.fingerprint != kept["fingerprint"]:
            raise ValueError("the plan file does not match its fingerprint")
        return plan
