"""Words of single texts and their hashes: one dictionary probe a word."""

from __future__ import annotations

import numpy as np
import xxhash

from .caches import kept

MAX_WORDS_KEPT = 600_000
#: ASCII letters in lower case, digits and all other bytes as they are; every other ASCII byte is a blank.
WORD_BYTES = bytes(
    b if b > 127 or chr(b).isdigit() or chr(b).islower() else b + 32 if chr(b).isupper() else 32 for b in range(256)
)


class Hashes(dict):
    """word -> 64-bit hash, kept for short words up to a fixed number."""

    def __missing__(self, word: bytes) -> int:
        value = xxhash.xxh3_64_intdigest(word)
        if len(word) <= 48:
            self[word] = value
        return value


_hashes = kept("words", Hashes())


def blank_words(text: str) -> list[bytes]:
    """A-Z in lower case, cut at ASCII white space."""
    return text.encode("utf-8", "surrogatepass").lower().split()


def plain_words(text: str) -> list[bytes]:
    """Lower case, cut at every ASCII byte that is neither letter nor digit."""
    return text.lower().encode("utf-8", "surrogatepass").translate(WORD_BYTES).split()


def word_hashes(words: list[bytes]) -> np.ndarray:
    out = np.fromiter(map(_hashes.__getitem__, words), dtype=np.uint64, count=len(words))
    if len(_hashes) > MAX_WORDS_KEPT:
        _hashes.clear()
    return out
