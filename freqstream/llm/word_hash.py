"""Words and word shingles as 64-bit numbers, for operators that compare texts by shingles of five words."""

from __future__ import annotations

import re

import numpy as np
import xxhash

from .common import FORGET

SHINGLE = 5
PUNCTUATION = re.compile(r"[\W_]+")
CACHE = 300_000
_ODD = np.uint64(0x9E3779B97F4A7C15)


class _Words(dict):
    """Hash of a white-space-free chunk's letters and digits in lower case; 0 if it has none."""

    def __missing__(self, chunk: str) -> int:
        if len(self) >= CACHE:
            self.clear()
        word = PUNCTUATION.sub("", chunk.lower())
        n = self[chunk] = xxhash.xxh64_intdigest(word) or 1 if word else 0
        return n


WORDS = _Words()
FORGET["shingles"] = WORDS.clear


def mixed(h: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def word_hashes(text: str | None) -> np.ndarray:
    chunks = (text or "").split()
    words = np.fromiter(map(WORDS.__getitem__, chunks), np.uint64, len(chunks))
    return words[words != 0]


def shingle_set(text: str | None, size: int = SHINGLE) -> np.ndarray:
    """The sorted different shingle hashes of a text; a text of fewer words is one shingle, without words it has none."""
    words = word_hashes(text)
    if not len(words):
        return words
    n = min(size, len(words))
    h = np.full(len(words) - n + 1, n, np.uint64)
    for k in range(n):
        h = h * _ODD + words[k : len(words) - n + 1 + k]
    return np.unique(mixed(h))
