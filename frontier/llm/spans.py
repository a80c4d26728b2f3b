"""Substring dedup by sliding sentence spans.

Every run of consecutive sentences is hashed: runs of `sentences` sentences, and all shorter
runs that hold `words` words (so that a long passage of few sentences is caught as
well). Runs are joined globally by hash; the first place of a run stays, and the sentences
covered by any later place are removed. Only hashes and positions are shuffled for the
search; texts move once, to meet their removals.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.llm.kit import materialize, ship, small_batches
from frontier.llm.textkit import SPACES, WordScanner, flat, mix, slices

ship(__name__)


class SentenceCutter:
    """Sentences of a slice: a sentence ends after a line break, or after . ! ? (with closing quotes or brackets) before white space."""

    def __init__(self):
        self.scanner = WordScanner(SPACES, seed=5)
        self.ends = np.zeros(256, bool)
        self.ends[list(b".!?")] = True
        self.closers = np.zeros(256, bool)
        self.closers[list(b"\"')]}")] = True

    def cut(self, data: np.ndarray, bounds: np.ndarray):
        """(word starts, word ends, word hashes, document of each sentence, first word of each sentence plus the end)."""
        starts, ends, hashes, first = self.scanner.scan(data, bounds)
        if not len(starts):
            return starts, ends, hashes, np.zeros(0, np.int64), np.zeros(1, np.int64)
        tail = ends - 1
        for _ in range(3):
            back = self.closers[data[tail]] & (tail > starts)
            tail = tail - back
        stops = self.ends[data[tail]]
        lines = np.concatenate([[0], np.cumsum(data == 10)])
        broken = np.ones(len(starts), bool)
        broken[:-1] = lines[starts[1:]] > lines[ends[:-1]]
        last = stops | broken
        last[first[1:][first[1:] > 0] - 1] = True
        begin = np.concatenate([[0], np.flatnonzero(last) + 1])
        doc = np.searchsorted(first, begin[:-1], "right") - 1
        return starts, ends, hashes, doc, begin


def span_hashes(hashes, doc, begin, sentences: int, words: int):
    """(first sentence, number of sentences, two 64-bit hashes) of every span."""
    n = len(doc)
    place = np.arange(len(hashes), dtype=np.uint64)
    total = []
    for salt in (0x9FB21C651E98DF25, 0xC2B2AE3D27D4EB4F):
        inverse = pow(salt, -1, 1 << 64)
        up = np.multiply.accumulate(np.full(len(hashes) + 1, salt, np.uint64)) if len(hashes) else np.zeros(1, np.uint64)
        down = np.multiply.accumulate(np.full(len(hashes) + 1, inverse, np.uint64)) if len(hashes) else np.zeros(1, np.uint64)
        total.append((np.concatenate([[np.uint64(0)], np.cumsum(mix(hashes + np.uint64(salt & 0xFFFF)) * up[place.astype(np.int64)])]), down))
    found = []
    for k in range(1, sentences + 1):
        at = np.arange(n - k + 1)
        at = at[doc[at] == doc[at + k - 1]] if len(at) else at
        if k < sentences:
            at = at[begin[at + k] - begin[at] >= words]
        a, b = begin[at], begin[at + k]
        pair = [mix((t[b] - t[a]) * down[a] + (b - a).astype(np.uint64)) for t, down in total]
        found.append((at, np.full(len(at), k), *pair))
    return [np.concatenate(x) for x in zip(*found)]


def announce(sentences: int, words: int):
    """(doc_id, text, body) -> one row per span: two hashes, document, hash of its text, first sentence, number of sentences."""

    def work(batches):
        cutter = SentenceCutter()
        for batch in slices(batches, 1):
            data, bounds = flat(batch.column(1))
            _, _, hashes, doc, begin = cutter.cut(data, bounds)
            at, k, h1, h2 = span_hashes(hashes, doc, begin, sentences, words)
            own = np.searchsorted(doc, doc[at])  # first sentence of the document
            of = pa.array(doc[at])
            yield pa.RecordBatch.from_arrays(
                [pa.array(h1.view(np.int64)), pa.array(h2.view(np.int64)), batch.column(0).take(of), batch.column(2).take(of), pa.array((at - own).astype(np.int32)), pa.array(k.astype(np.int8))],
                names=["h1", "h2", "doc_id", "body", "at", "k"],
            )

    return work


def remove(batches):
    """(doc_id, text, cuts) -> the text without the sentences that the packed cuts cover."""
    cutter = SentenceCutter()
    for batch in slices(batches, 1):
        data, bounds = flat(batch.column(1))
        starts, _, _, doc, begin = cutter.cut(data, bounds)
        first = np.searchsorted(doc, np.arange(batch.num_rows + 1))
        texts, counts, gone, words = [], [], [], []
        for d, cuts in enumerate(batch.column(2).to_pylist()):
            n = int(first[d + 1] - first[d])
            text = batch.column(1)[d].as_py()
            cover = np.zeros(n + 1, np.int64)
            for at, k in (x.values() for x in cuts or ()):
                cover[at] += 1
                cover[at + k] -= 1
            dead = np.cumsum(cover)[:n] > 0
            lost = 0
            if dead.any():
                raw = data[bounds[d] : bounds[d + 1]].tobytes()
                edge = np.append(starts[begin[first[d] : first[d + 1]]] - bounds[d], len(raw))
                edge[0] = 0
                text = b"".join(raw[edge[i] : edge[i + 1]] for i in np.flatnonzero(~dead)).decode()
                size = np.diff(begin[first[d] : first[d + 1] + 1])
                lost = int(size[dead].sum())
            texts.append(text)
            counts.append(n)
            gone.append(int(dead.sum()))
            words.append(lost)
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), pa.array(counts, pa.int64()), pa.array(gone, pa.int64()), pa.array(words, pa.int64()), pa.array(texts, pa.string()), batch.column(3)],
            names=["doc_id", "n_sentences", "n_removed", "n_words_removed", "text", "first_ids"],
        )


def bodies(docs: DataFrame) -> DataFrame:
    """doc_id, text and a hash of the text: rows repeating a doc_id with another text are other documents."""
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return texts.withColumn("body", F.xxhash64("text"))


def repeated_spans(docs: DataFrame, sentences: int = 3, words: int = 25) -> DataFrame:
    """(doc_id, body, at, k, first_id): every place of a span that also stands earlier, in order of doc_id, text hash and position."""
    small_batches(docs.sparkSession)
    spans = bodies(docs).where("doc_id is not null").mapInArrow(announce(sentences, words), "h1 long, h2 long, doc_id long, body long, at int, k byte")
    spans = materialize(spans, "spans")
    place = F.struct("doc_id", "body", "at")
    first = spans.groupBy("h1", "h2", "k").agg(F.min(place).alias("first"), F.max(place).alias("last")).where("first <> last")
    # a table of its own, so that the join deals both sides anew and a hot span can be split over tasks
    first = materialize(first.select("h1", "h2", "k", "first"), "span-firsts")
    found = spans.join(first, ["h1", "h2", "k"])
    return found.where("doc_id <> first.doc_id or body <> first.body or at <> first.at").select("doc_id", "body", "at", "k", F.col("first.doc_id").alias("first_id"))


def drop_repeated_spans(docs: DataFrame, sentences: int = 3, words: int = 25) -> DataFrame:
    """doc_id, n_sentences, n_removed, n_words_removed, text (what stays), first_ids of every row of `docs`.

    first_ids lists the documents that hold the removed passages first. Columns used: doc_id,
    text; others are ignored.

    Defined cases: a null or empty text has no sentences and comes back unchanged; a null doc_id takes
    no part and comes back unchanged; rows repeating both doc_id and text are one document, so they do not
    empty each other and come back alike; rows repeating a doc_id with another text are documents of their
    own, in the order of a hash of the text; a text whose sentences all repeat earlier ones comes back
    empty; an empty table gives no rows.
    """
    found = repeated_spans(docs, sentences, words).groupBy("doc_id", "body", "at", "k").agg(F.min("first_id").alias("first_id"))
    cuts = found.groupBy("doc_id", "body").agg(F.collect_list(F.struct("at", "k")).alias("cuts"), F.sort_array(F.collect_set("first_id")).alias("first_ids"))
    joined = bodies(docs).join(materialize(cuts, "span-cuts"), ["doc_id", "body"], "left")
    cleaned = joined.select("doc_id", "text", F.col("cuts").cast("array<struct<at:int,k:int>>").alias("cuts"), "first_ids")
    schema = "doc_id long, n_sentences long, n_removed long, n_words_removed long, text string, first_ids array<long>"
    return cleaned.mapInArrow(remove, schema)
