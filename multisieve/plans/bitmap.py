"""Window bitmaps: one bit for each value of a window of one to three bytes."""

from __future__ import annotations

import itertools
from collections.abc import Iterable

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc


def case_variants(fragment: bytes) -> list[bytes]:
    """Every ASCII case variant of a fragment."""
    choices = [(c, c ^ 32) if 65 <= (c & ~32) <= 90 else (c,) for c in fragment]
    return [bytes(x) for x in itertools.product(*choices)]


class WindowBitmap:
    """Byte-per-entry table for probing; ``packed`` is the stored form."""

    def __init__(self, width: int = 2):
        if width not in (1, 2, 3):
            raise ValueError("window width must be 1, 2 or 3 bytes")
        self.width = width
        self.table = np.zeros(1 << (8 * width), dtype=np.uint8)

    def add(self, fragment: bytes, nocase: bool = False) -> None:
        """Set the fragment's bit; a short fragment sets every completion to the window."""
        for variant in case_variants(fragment) if nocase else (fragment,):
            missing = self.width - len(variant)
            low = int.from_bytes(variant, "big") << (8 * missing)
            self.table[low : low + (1 << (8 * missing))] = 1

    @classmethod
    def from_fragments(cls, fragments: Iterable[tuple[bytes, bool]], width: int = 2) -> WindowBitmap:
        out, plain = cls(width), []
        for fragment, nocase in fragments:
            if nocase or len(fragment) < width:
                out.add(fragment, nocase)
            else:
                plain.append(fragment)
        columns = np.frombuffer(b"".join(plain), dtype=np.uint8).reshape(-1, width)
        value = np.zeros(len(columns), dtype=np.int64)
        for k in range(width):
            value = value << 8 | columns[:, k]
        out.table[value] = 1
        return out

    @property
    def bits(self) -> int:
        return int(self.table.sum())

    @property
    def packed(self) -> np.ndarray:
        return np.packbits(self.table)

    def expected_pass(self) -> float:
        """Pass rate on uniformly random input."""
        return self.bits / len(self.table)

    def probe(self, windows: np.ndarray) -> np.ndarray:
        return gather(self.table, windows)


def gather(table: np.ndarray, at: np.ndarray) -> np.ndarray:
    """table[at] for narrow unsigned ``at`` that the table covers; it is not widened on the way."""
    return pc.take(pa.array(table), pa.array(at), boundscheck=False).to_numpy(zero_copy_only=False)


def where(flags: np.ndarray) -> np.ndarray:
    """Positions of the entries that are not 0."""
    return np.flatnonzero(flags if flags.dtype == bool else flags != 0)


def windows_of(padded: np.ndarray, n: int, width: int) -> np.ndarray:
    """All n window values of a buffer that has width - 1 bytes of padding behind it."""
    if width == 1:
        return padded[:n]
    value = padded[:n].astype(np.uint16 if width == 2 else np.uint32)
    for k in range(1, width):
        value = (value << 8) | padded[k : n + k]
    return value
