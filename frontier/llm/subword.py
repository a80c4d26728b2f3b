"""Hashed subword features of a batch of texts, computed once per distinct word of a slice."""

from __future__ import annotations

import numpy as np

from frontier.llm.kit import ship
from frontier.llm.textkit import BREAK_BYTES, WordScanner, mix

ship(__name__)


class Subwords:
    """Words (runs of letters, digits and non-ASCII bytes, A-Z lower-cased) and their hashed byte n-grams.

    An n-gram of `<word>` has one of the given byte lengths and never leaves its word; the whole
    word is a feature as well. Features are numbered 0 .. buckets-1.
    """

    def __init__(self, lengths: tuple[int, ...], buckets: int):
        self.scanner = WordScanner(BREAK_BYTES)
        self.lengths, self.buckets = lengths, np.uint64(buckets)

    def distinct(self, data: np.ndarray, bounds: np.ndarray):
        """(of_word, doc, vocabulary starts, vocabulary ends, vocabulary hashes): words as vocabulary numbers, with their documents."""
        starts, ends, hashes, first = self.scanner.scan(data, bounds)
        vocabulary, at, of_word = np.unique(hashes, return_index=True, return_inverse=True)
        doc = np.repeat(np.arange(len(bounds) - 1), np.diff(first))
        return of_word, doc, starts[at], ends[at], vocabulary

    def features(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray, hashes: np.ndarray):
        """(word, feature): the features of each vocabulary word, with repetitions."""
        size = ends - starts + 2
        offset = np.concatenate([[0], np.cumsum(size)])
        owner = np.repeat(np.arange(len(starts)), size)
        inner = np.arange(offset[-1]) - offset[owner]
        codes = self.scanner.codes
        padded = np.full(offset[-1], np.uint64(0x5851F42D4C957F2D))
        body = (inner > 0) & (inner < size[owner] - 1)
        padded[body] = codes[data[starts[owner[body]] + inner[body] - 1]]
        words, found = [np.arange(len(starts))], [mix(hashes + np.uint64(77)) % self.buckets]
        left = offset[owner + 1] - np.arange(offset[-1])
        rolled = np.zeros(offset[-1], np.uint64)
        for n in range(1, max(self.lengths) + 1):
            rolled[: len(rolled) - n + 1] = rolled[: len(rolled) - n + 1] * np.uint64(0x9FB21C651E98DF25) + padded[n - 1 :]
            if n in self.lengths:
                at = np.flatnonzero(left >= n)
                words.append(owner[at])
                found.append(mix(rolled[at] + np.uint64(n)) % self.buckets)
        return np.concatenate(words), np.concatenate(found).astype(np.int64)
