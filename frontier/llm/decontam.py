"""Benchmark decontamination with suffix arrays of the training text.

Each task turns its shard of documents into a suffix array over word hashes and looks up
every suffix of the benchmark items by binary search; equal ranges give the locations of
verbatim matches, which are then extended to their longest length. The array is sparse:
a position whose first words do not start any benchmark suffix cannot lie in a match and
is left out before sorting, so the array holds little more than the contaminated text.

Benchmark items travel to the executors in blocks of at most `block_chars` characters,
whose size is checked while reading; a larger benchmark means more passes over a task's
texts within the same stage, not larger blocks. Texts are never shuffled.
"""

from __future__ import annotations

import hashlib
from types import SimpleNamespace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.llm.kit import materialize, ship, small_batches
from frontier.llm.textkit import BREAK_BYTES, WordScanner, flat, runs, slices

ship(__name__)

LEAD = 4  # words by which positions are pre-selected
SHARD = 400_000  # suffixes sorted at once


def rows_of(words: np.ndarray, at: np.ndarray, end: np.ndarray, width: int) -> np.ndarray:
    """First `width` words of the suffixes at `at`, as comparable byte rows; zeros beyond `end`."""
    where = at[:, None] + np.arange(width)
    out = np.where(where < end[:, None], words[np.minimum(where, max(len(words) - 1, 0))], np.uint64(0))
    return out.astype(">u8")


def as_keys(rows: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(rows).view(f"V{rows.shape[1] * 8}").ravel()


class Block:
    """Benchmark suffixes: sorted windows, the items of each window, and the pre-selection sets."""

    def __init__(self, texts: list[str], names: list[str], width: int):
        scanner = WordScanner(BREAK_BYTES)
        data, bounds = flat(pa.array(texts, pa.string()))
        _, _, words, first = scanner.scan(data, bounds)
        begin, stop = first[:-1], first[1:]
        size = np.minimum(width, stop - begin)
        item = np.repeat(np.arange(len(texts)), np.where(size > 0, stop - begin - size + 1, 0))
        offset = np.concatenate([np.arange(n) for n in np.where(size > 0, stop - begin - size + 1, 0)] or [np.zeros(0, np.int64)])
        at = begin[item] + offset
        length = size[item]
        low = rows_of(words, at, at + length, width)
        high = np.where(np.arange(width) < length[:, None], low, np.iinfo(np.uint64).max).astype(">u8")
        order = np.argsort(as_keys(low), kind="stable")
        self.low, self.high = as_keys(low)[order], as_keys(high)[order]
        self.length, self.item = length[order], item[order]
        self.words, self.at, self.stop = words, at[order], stop[item][order]
        self.names = names
        self.leads = {k: np.unique(rows_hash(low, k)[length == k if k < LEAD else length >= LEAD]) for k in range(1, LEAD + 1)}
        self.width = width


def rows_hash(rows: np.ndarray, k: int) -> np.ndarray:
    """The hash that textkit.runs gives to the first k words of each row."""
    if not len(rows):
        return np.zeros(0, np.uint64)
    flat_words = rows[:, :k].astype(np.uint64).ravel()
    return runs(np.ascontiguousarray(flat_words), k)[::k] if k > 1 else runs(flat_words, 1)


def member(values: np.ndarray, known: np.ndarray) -> np.ndarray:
    """Which values are in the sorted array `known`; a bitmap rules most of them out first."""
    if not len(known) or not len(values):
        return np.zeros(len(values), bool)
    bits = np.zeros(1 << 20, bool)
    bits[known & np.uint64(0xFFFFF)] = True
    maybe = np.flatnonzero(bits[values & np.uint64(0xFFFFF)])
    at = np.searchsorted(known, values[maybe])
    at[at == len(known)] = 0
    out = np.zeros(len(values), bool)
    out[maybe[known[at] == values[maybe]]] = True
    return out


def searcher(block, final: bool):
    """Batches (id, text, spans, items, longest, n_words) -> the same with this block's matches added.

    spans: matched word ranges as packed (start, end) pairs; items: names of matched items.
    """
    def shard(parts, block):
        words = np.concatenate([p[0] for p in parts])
        shift = np.cumsum([0, *[len(p[0]) for p in parts]])
        at = np.concatenate([p[1] + s for p, s in zip(parts, shift)])
        end = np.concatenate([p[2] + s for p, s in zip(parts, shift)])
        doc = np.concatenate([p[3] for p in parts])
        keys = as_keys(rows_of(words, at, end, block.width))
        order = np.argsort(keys, kind="stable")  # the suffix array of the shard
        keys = keys[order]
        lo = np.searchsorted(keys, block.low, "left")
        hi = np.searchsorted(keys, block.high, "right")
        hit = np.flatnonzero(hi > lo)
        window = np.repeat(hit, (hi - lo)[hit])
        place = order[np.concatenate([np.arange(lo[w], hi[w]) for w in hit] or [np.zeros(0, np.int64)]).astype(np.int64)]
        reach = block.length[window].copy()
        live = np.arange(len(window))
        while len(live):
            a, b = at[place[live]] + reach[live], block.at[window[live]] + reach[live]
            ok = (a < end[place[live]]) & (b < block.stop[window[live]])
            live, a, b = live[ok], a[ok], b[ok]
            live = live[words[a] == block.words[b]]
            reach[live] += 1
        return doc[place], at[place], block.length[window], block.item[window], reach

    def work(batches):
        b = SimpleNamespace(**block.value)
        scanner = WordScanner(BREAK_BYTES)
        held, parts, waiting = [], [], 0

        def flush():
            nonlocal held, parts, waiting
            base = np.cumsum([0, *[h[0].num_rows for h in held]])
            found = shard(parts, b) if parts else None
            if found is not None and len(found[0]):
                doc, at, length, item, reach = found
                order = np.argsort(doc, kind="stable")
                doc, at, length, item, reach = (x[order] for x in (doc, at, length, item, reach))
                first = np.searchsorted(doc, np.arange(base[-1] + 1))
            shift = np.cumsum([0, *[len(p[0]) for p in parts]])
            out = []
            for k, (batch, firsts, slot) in enumerate(held):
                spans, items, longest, n_words = [], [], [], []
                for i in range(batch.num_rows):
                    d = base[k] + i
                    old_spans = batch.column(2)[i].as_py() or b""
                    old_items = batch.column(3)[i].as_py() or []
                    best = batch.column(4)[i].as_py() or 0
                    if found is not None and len(found[0]) and first[d + 1] > first[d]:
                        part = slice(first[d], first[d + 1])
                        start = at[part] - shift[slot] - firsts[i]
                        pairs = np.unique(np.stack([start, start + length[part]], axis=1), axis=0)
                        old_spans += pairs.astype("<i8").tobytes()
                        old_items = sorted({*old_items, *(b.names[x] for x in np.unique(item[part]) if b.names[x] is not None)})
                        best = max(best, int(reach[part].max()))
                    spans.append(old_spans)
                    items.append(old_items)
                    longest.append(best)
                    n_words.append(int(firsts[i + 1] - firsts[i]))
                out.append((batch, spans, items, longest, n_words))
            held, parts, waiting = [], [], 0
            return out

        def emit(done):
            for batch, spans, items, longest, n_words in done:
                if final:
                    n_hit = []
                    for s, n in zip(spans, n_words):
                        edge = np.zeros(n + 1, np.int64)
                        if s:
                            pairs = np.frombuffer(s, "<i8").reshape(-1, 2)
                            np.add.at(edge, pairs[:, 0], 1)
                            np.add.at(edge, pairs[:, 1], -1)
                        n_hit.append(int((np.cumsum(edge)[:n] > 0).sum()))
                    yield pa.RecordBatch.from_arrays(
                        [
                            batch.column(0),
                            pa.array(n_words, pa.int64()),
                            pa.array(n_hit, pa.int64()),
                            pa.array([len(x) for x in items], pa.int64()),
                            pa.array([hashlib.sha256(",".join(x).encode()).hexdigest() for x in items], pa.string()),
                            pa.array([h > 0 and 20 * h >= n for h, n in zip(n_hit, n_words)], pa.bool_()),
                            pa.array(items, pa.list_(pa.string())),
                            pa.array(longest, pa.int64()),
                            pa.array(spans, pa.binary()),
                        ],
                        names=["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated", "items", "longest_match", "spans"],
                    )
                else:
                    yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(spans, pa.binary()), pa.array(items, pa.list_(pa.string())), pa.array(longest, pa.int64())], names=["doc_id", "text", "spans", "items", "longest"])

        for batch in slices(batches, 1):
            data, bounds = flat(batch.column(1))
            _, _, words, first = scanner.scan(data, bounds)
            stop = np.repeat(first[1:], np.diff(first))
            chosen = np.zeros(len(words), bool)
            for k, known in b.leads.items():
                if len(known):
                    grams = runs(words, k)
                    chosen[: len(grams)] |= member(grams, known)
            at = np.flatnonzero(chosen)
            base = sum(h[0].num_rows for h in held)
            slot = len(parts)
            if len(at):
                parts.append((words, at, stop[at], base + np.searchsorted(first, at, "right") - 1))
                waiting += len(words)
            else:
                parts.append((words[:0], at, at, at))
            held.append((batch.select([0, 0, 2, 3, 4]) if final else batch, first, slot))
            if waiting > SHARD * 10 or len(held) >= 24 or sum(len(p[1]) for p in parts) > SHARD:
                yield from emit(flush())
        yield from emit(flush())

    return work


FOUND = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean, items array<string>, longest_match long, spans binary"


def benchmark_blocks(benchmark: DataFrame, block_chars: int):
    """Items in blocks of at most `block_chars` characters (a longer item is a block of its own)."""
    texts, names, held = [], [], 0
    for row in benchmark.select(F.col("item_id").cast("string").alias("i"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("t")).toLocalIterator():
        if texts and held + len(row.t) > block_chars:
            yield texts, names
            texts, names, held = [], [], 0
        texts.append(row.t)
        names.append(row.i)
        held += len(row.t)
    yield texts, names


def contamination(docs: DataFrame, benchmark: DataFrame, width: int = 13, block_chars: int = 2_000_000) -> DataFrame:
    """One row per document: word count, words inside occurring windows, items, longest verbatim match.

    Words are runs of digits, letters a-z (A-Z lower-cased) and non-ASCII characters. A window is
    `width` consecutive words of an item, or all words of a shorter item. `contaminated`: at least
    a twentieth of the document's words are hit. `spans` holds the matched word ranges as pairs of
    little-endian 64-bit integers.

    Defined cases: null text or a text without words has no hits; an item without words matches
    nothing; an item with a null item_id marks words but is not listed; repeated rows are judged
    row by row; empty tables are fine on both sides; columns beyond those named are ignored.
    """
    small_batches(docs.sparkSession)
    sc = docs.sparkSession.sparkContext
    now = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"),
        F.lit(None).cast("binary").alias("spans"), F.lit(None).cast("array<string>").alias("items"), F.lit(None).cast("long").alias("longest"),
    )
    blocks = benchmark_blocks(benchmark, block_chars)
    block = next(blocks)
    while block is not None:
        after = next(blocks, None)
        sent = sc.broadcast(vars(Block(*block, width)))  # plain arrays: workers need no class of ours
        schema = FOUND if after is None else "doc_id long, text string, spans binary, items array<string>, longest long"
        now = now.mapInArrow(searcher(sent, after is None), schema)
        block = after
    return now


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, **how) -> DataFrame:
    """The rows of `docs` that are not contaminated; columns unchanged.

    Defined cases: null and empty texts stay; rows repeating a doc_id are one document to it, which goes if
    any of its texts is contaminated; a row without an id stays; an empty benchmark removes nothing.
    """
    lost = contamination(docs, benchmark, **how).where("contaminated").select("doc_id").distinct()
    return docs.join(materialize(lost, "decontam-lost"), "doc_id", "left_anti").select(*docs.columns)
