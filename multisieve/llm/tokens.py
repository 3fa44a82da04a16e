"""Token ids of whole texts under a public byte-level BPE vocabulary file.

In the vocabulary's splitting rule a single space always begins a new piece, so a text may
be encoded chunk by chunk between single spaces; chunks are encoded once and remembered as
raw little-endian ids. Texts with double spaces, and chunks met for the first time, go
through a compiled encoder built from the same vocabulary; texts that hold special tokens
or characters on whose class two Unicode tables might differ go to the tokenizer itself.
"""

from __future__ import annotations

import re
import sys
from array import array

EOS = 0
GENERATION = 400_000

# Fixed value: the splitting rule of byte-level BPE vocabularies of this family.
SPLITTING = r"'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
# Characters whose class (letter, number, space, other) is old and settled.
_SETTLED = re.compile("[^\t\n\r\x20-\x7e¡-ɏΑ-ΡΣ-ώЀ-џ‐-‧‰-⁞ぁ-ゔァ-ヺ一-龥가-힣]")


class Encoder:
    """Encodes texts with the tokenizer at ``path``; its memory of chunks is bounded."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.specials = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.core = _compiled(self.tokenizer)
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}

    def _chunk(self, chunk: str) -> bytes:
        ids = self.old.get(chunk)
        if ids is None:
            ids = _raw(self.core.encode_ordinary(chunk))
        if len(self.young) >= GENERATION:
            self.old, self.young = self.young, {}
        self.young[chunk] = ids
        return ids

    def encode(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit numbers, without a closing id."""
        if _SETTLED.search(text) or any(s in text for s in self.specials):
            return _raw(self.tokenizer.encode(text, add_special_tokens=False).ids)
        if "  " in text or text[:1] == " " or text[-1:] == " ":
            return _raw(self.core.encode_ordinary(text))
        chunks = text.replace(" ", "\0 ").split("\0")
        found = list(map(self.young.get, chunks))
        if None in found:
            found = [self._chunk(c) if ids is None else ids for c, ids in zip(chunks, found, strict=True)]
        return b"".join(found)


def _raw(ids: list[int]) -> bytes:
    numbers = array("I", ids)
    if sys.byteorder == "big":
        numbers.byteswap()
    return numbers.tobytes()


def _compiled(tokenizer):
    """The tokenizer's vocabulary and merge order in a compiled encoder without special tokens."""
    import tiktoken

    alphabet = _byte_alphabet()
    added = set(tokenizer.get_added_tokens_decoder())
    ranks = {
        bytes(alphabet[c] for c in word): number
        for word, number in tokenizer.get_vocab(with_added_tokens=True).items()
        if number not in added
    }
    return tiktoken.Encoding("own", pat_str=SPLITTING, mergeable_ranks=ranks, special_tokens={})


def _byte_alphabet() -> dict[str, int]:
    """Character -> byte of byte-level vocabularies: visible Latin-1 stands for itself, the
    other bytes follow from 256 on."""
    visible = [*range(33, 127), *range(161, 173), *range(174, 256)]
    table = {chr(b): b for b in visible}
    hidden = [b for b in range(256) if b not in set(visible)]
    return table | {chr(256 + k): b for k, b in enumerate(hidden)}
