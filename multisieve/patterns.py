"""Pattern sets: validation, ASCII folding, grouping of equal strings."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame

FOLD = np.arange(256, dtype=np.uint8)
FOLD[65:91] += 32
_FOLD_BYTES = FOLD.tobytes()


def fold(raw: bytes) -> bytes:
    """ASCII letters in lower case; other bytes as they are."""
    return raw.translate(_FOLD_BYTES)


@dataclass(frozen=True)
class Pattern:
    pid: int
    raw: bytes
    nocase: bool = False
    group: str | None = None

    def __post_init__(self):
        if not self.raw:
            raise ValueError(f"pattern {self.pid} is empty")


class PatternSet:
    """Distinct (bytes, nocase) entries, each with all the pattern ids that share them."""

    def __init__(self, patterns: Iterable[Pattern]):
        owners: dict[tuple[bytes, bool], list[int]] = {}
        for p in patterns:
            owners.setdefault((fold(p.raw) if p.nocase else p.raw, p.nocase), []).append(p.pid)
        self.entries = sorted(owners)
        self.pids = [sorted(owners[e]) for e in self.entries]
        self.raw = [raw for raw, _ in self.entries]
        self.nocase = np.array([n for _, n in self.entries], dtype=bool)
        self.lengths = np.array([len(r) for r in self.raw], dtype=np.int64)
        self.starts = np.concatenate([[0], np.cumsum(self.lengths)]).astype(np.int64)
        self.blob = np.frombuffer(b"".join(self.raw), dtype=np.uint8)
        self.pid_starts = np.concatenate([[0], np.cumsum([len(p) for p in self.pids])]).astype(np.int64)
        self.pid_flat = np.array([p for ps in self.pids for p in ps], dtype=np.int64)

    def __len__(self) -> int:
        return len(self.entries)

    @property
    def longest(self) -> int:
        return int(self.lengths.max()) if len(self.lengths) else 0

    @classmethod
    def of(cls, source: DataFrame | Iterable) -> PatternSet:
        """From a patterns table, Pattern objects, (pid, bytes-or-text) pairs or plain strings."""
        if isinstance(source, DataFrame):
            names = source.columns
            rows = source.select(
                "pid", "pat", *(c for c in ("nocase", "grp") if c in names)
            ).collect()
            return cls(
                Pattern(r["pid"], _raw(r["pat"]), bool(r["nocase"]) if "nocase" in names else False) for r in rows
            )
        found = []
        for k, x in enumerate(source):
            if isinstance(x, Pattern):
                found.append(x)
            elif isinstance(x, tuple):
                found.append(Pattern(x[0], _raw(x[1]), *x[2:]))
            else:
                found.append(Pattern(k, _raw(x)))
        return cls(found)

    def only(self, keep: np.ndarray) -> PatternSet:
        chosen = PatternSet([])
        chosen.__init__(
            Pattern(pid, self.raw[e], bool(self.nocase[e])) for e in np.flatnonzero(keep) for pid in self.pids[e]
        )
        return chosen


def _raw(x: str | bytes | bytearray) -> bytes:
    return x.encode() if isinstance(x, str) else bytes(x)
