"""Word lookups that Python stages keep between batches."""

from __future__ import annotations

import re

import numpy as np

_LETTERS = re.compile(r"[^\W\d_]+")


def letter_words(text: str | None) -> list[str]:
    """Lower-cased runs of letters (and of other non-digit word characters)."""
    return _LETTERS.findall(text.lower()) if text else []


class Numbering(dict):
    """Gives each new key the next number; ``new`` lists the keys since the last look."""

    def __init__(self):
        super().__init__()
        self.new: list = []

    def __missing__(self, key):
        self[key] = n = len(self)
        self.new.append(key)
        return n

    def of(self, keys: list) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, keys), np.int64, len(keys))

    def taken(self) -> list:
        new, self.new = self.new, []
        return new


def hashed(words: list[str], seed: int = 11) -> np.ndarray:
    """64-bit hashes of words, as unsigned numbers."""
    import xxhash

    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(w, seed) for w in words), np.uint64, len(words))
