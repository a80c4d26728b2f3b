"""Vectorised text kernels: words and their 64-bit hashes straight from Arrow buffers.

A whole Arrow batch is treated as one byte array. Word borders come from a 256-entry
table, and word hashes from differences of a running polynomial sum, so no Python loop
runs per word or per character. Batches are cut into slices of a few MB, which bounds a
worker's memory whatever the batch size; a single longer document is a slice of its own.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from frontier.llm.kit import ship

ship(__name__)

#: ASCII white space.
SPACES = (32, 9, 10, 11, 12, 13)
#: ASCII bytes that are neither digits nor letters.
BREAK_BYTES = (*range(0x00, 0x30), *range(0x3A, 0x41), *range(0x5B, 0x61), *range(0x7B, 0x80))
SLICE_BYTES = 2_000_000


def mix(x: np.ndarray) -> np.ndarray:
    """Finalise 64-bit values so that every output bit depends on every input bit."""
    x = x ^ (x >> np.uint64(30))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column; null counts as empty."""
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    buffers = column.buffers()
    bounds = np.frombuffer(buffers[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(buffers[2], np.uint8) if buffers[2] is not None else np.zeros(0, np.uint8)
    return data[bounds[0] : bounds[-1]], bounds - bounds[0]


def slices(batches: Iterator[pa.RecordBatch], text: int, limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Batches cut so that the text column of each part has about `limit` bytes (or one row)."""
    for batch in batches:
        if not batch.num_rows:
            continue
        _, bounds = flat(batch.column(text))
        at = 0
        while at < batch.num_rows:
            to = max(at + 1, int(np.searchsorted(bounds, bounds[at] + limit, "right")) - 1)
            yield batch.slice(at, to - at)
            at = to
        del batch
    release()


def release() -> None:
    """Give freed memory back at the end of a task: an idle worker should not sit on it."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


class WordScanner:
    """Words of byte strings: borders by a table of separator bytes, hashes of the lower-cased bytes."""

    def __init__(self, separators, seed: int = 1, fold: bool = True):
        self.word = np.ones(256, np.uint8)
        self.word[list(separators)] = 0
        codes = np.arange(256, dtype=np.uint64)
        if fold:
            codes[65:91] += np.uint64(32)
        self.codes = mix(codes * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed)) | np.uint64(1)
        self._powers(1 << 17)

    def _powers(self, size: int) -> None:
        base = 0xD1342543DE82EF95
        inverse = pow(base, -1, 1 << 64)
        self.up = np.multiply.accumulate(np.concatenate([[np.uint64(1)], np.full(size, base, np.uint64)]))
        self.down = np.multiply.accumulate(np.concatenate([[np.uint64(1)], np.full(size, inverse, np.uint64)]))

    def borders(self, data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Start and end (exclusive) of every word; a word never crosses a document border."""
        inside = self.word[data]
        if not len(data):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        begin = inside.copy()
        begin[1:] &= 1 - inside[:-1]
        cut = bounds[(bounds > 0) & (bounds < len(data))]
        begin[cut] = inside[cut]
        end = np.zeros(len(data) + 1, np.uint8)
        end[1:] = inside
        end[1:-1] &= 1 - inside[1:]
        end[cut] = inside[cut - 1]
        return np.flatnonzero(begin), np.flatnonzero(end)

    def hashes(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        out = np.empty(len(starts), np.uint64)
        at, size = 0, len(self.up) - 1
        while at < len(starts):
            origin = starts[at]
            if ends[at] - origin > size:
                self._powers(int(ends[at] - origin))
                size = len(self.up) - 1
            to = max(at + 1, int(np.searchsorted(ends, origin + size, "right")))
            part = self.codes[data[origin : ends[to - 1]]]
            part *= self.up[: len(part)]
            total = np.empty(len(part) + 1, np.uint64)
            total[0] = 0
            np.cumsum(part, out=total[1:])
            s = starts[at:to] - origin
            out[at:to] = (total[ends[at:to] - origin] - total[s]) * self.down[s]
            at = to
        return mix(out + (ends - starts).astype(np.uint64))

    def scan(self, data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(starts, ends, hashes, first): words of document d are first[d] .. first[d+1]."""
        starts, ends = self.borders(data, bounds)
        return starts, ends, self.hashes(data, starts, ends), np.searchsorted(starts, bounds)


def runs(hashes: np.ndarray, length: int, seed: int = 0) -> np.ndarray:
    """Hash of every run of `length` consecutive word hashes (by start; shorter array)."""
    n = len(hashes) - length + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.full(n, seed, np.uint64)
    for k in range(length):
        out *= np.uint64(0x9FB21C651E98DF25)
        out += hashes[k : k + n]
    return mix(out)
