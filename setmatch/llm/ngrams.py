"""Hashed word n-grams of many texts at once."""

from __future__ import annotations

import re

import numpy as np
import xxhash

from .common import WordHashes, pair_hash

RUN = re.compile(rb"(.)\1+", re.S)
#: Character classes of a word's shape: upper case, lower case, digit, any byte outside ASCII; punctuation stays.
SHAPE = bytes(65 if 65 <= b <= 90 else 97 if 97 <= b <= 122 else 48 if 48 <= b <= 57 else 117 if b > 127 else b for b in range(256))


class ShapeHashes(WordHashes):
    """Hash of a word's shape: its character classes with runs collapsed."""

    def __missing__(self, word: bytes) -> int:
        value = xxhash.xxh3_64_intdigest(RUN.sub(rb"\1", word.translate(SHAPE)), 7)
        if len(self) < self.most:
            self[word] = value
        return value


def joined(split: list[list[bytes]], hashes: WordHashes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of all words of all texts, the words of each text, and the text of each word."""
    sizes = np.fromiter(map(len, split), np.int64, len(split))
    h = hashes.array([w for words in split for w in words])
    return h, sizes, np.repeat(np.arange(len(split)), sizes)


def neighbours(h: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the bigrams within texts and the text of each."""
    inside = of[1:] == of[:-1]
    return pair_hash(h[:-1], h[1:])[inside], of[1:][inside]
