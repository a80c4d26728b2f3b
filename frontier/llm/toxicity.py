"""Toxicity by non-negative positive-unlabelled learning.

Confirmed toxic documents are the positives; the unlabelled texts are drawn from all
documents alike, confirmed ones included, as the risk estimate asks for. With class prior p the risk of a classifier is

    p * R+(positives as toxic) + max(0, R-(unlabelled as clean) - p * R-(positives as clean))

where the corrected second part estimates the risk on clean text and is kept from going
negative; while it is, a step is taken against it. The classifier is linear in hashed
word-part counts over the distinct words of a text, trained in numpy on a bounded sample;
all texts are scored where they lie.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.llm.kit import materialize, ship, small_batches
from frontier.llm.labelled import held_out, one_label, share_below
from frontier.llm.subword import Subwords
from frontier.llm.textkit import flat, slices

ship(__name__)

LENGTHS, BUCKETS = (5, 6, 7, 8), 1 << 20


def document_words(kit: Subwords, batch: pa.RecordBatch, text: int):
    """Distinct words of each document of a batch: (documents, word numbers) and the features of each word."""
    data, bounds = flat(batch.column(text))
    of_word, doc, starts, ends, hashes = kit.distinct(data, bounds)
    pairs = np.unique(doc * max(len(starts), 1) + of_word)
    word, feature = kit.features(data, starts, ends, hashes)
    return pairs // max(len(starts), 1), pairs % max(len(starts), 1), word, feature, len(starts)


def document_features(kit: Subwords, batch: pa.RecordBatch, text: int):
    """For each document in turn: its distinct features and the number of its words that hold each."""
    doc, number, word, feature, size = document_words(kit, batch, text)
    order = np.argsort(word, kind="stable")
    word, feature = word[order], feature[order]
    first = np.searchsorted(word, np.arange(size + 1))
    border = np.searchsorted(doc, np.arange(batch.num_rows + 1))
    for d in range(batch.num_rows):
        parts = [np.unique(feature[first[w] : first[w + 1]]) for w in number[border[d] : border[d + 1]]]
        yield np.unique(np.concatenate(parts), return_counts=True) if parts else (np.zeros(0, np.int64), np.zeros(0, np.int64))


def count_features(batches):
    """(label, text) -> (feature, clear, positive): how many unlabelled and positive texts of a partition hold each feature it met."""
    kit, held, any_text = Subwords(LENGTHS, BUCKETS), np.zeros((2, BUCKETS), np.int64), False
    for batch in slices(batches, 1, 1_000_000):
        for label, (found, _) in zip(batch.column(0).to_pylist(), document_features(kit, batch, 1)):
            held[label, found] += 1
            any_text = True
    met = np.flatnonzero(held.any(axis=0)) if any_text else np.zeros(0, np.int64)
    for at in range(0, len(met), 50_000):
        part = met[at : at + 50_000]
        yield pa.RecordBatch.from_arrays([pa.array(part), pa.array(held[0, part]), pa.array(held[1, part])], names=["feature", "clear", "positive"])


def sparse_rows(keep):
    """(label, text) -> chosen features of the document (by place in `keep`) with the number of its words that hold each."""

    def work(batches):
        kit = Subwords(LENGTHS, BUCKETS)
        for batch in slices(batches, 1, 1_000_000):
            ids, counts = [], []
            for found, n in document_features(kit, batch, 1):
                at = np.searchsorted(keep, found)
                at[at == len(keep)] = 0
                here = keep[at] == found if len(keep) else np.zeros(len(found), bool)
                ids.append(at[here].astype(np.int32))
                counts.append(n[here].astype(np.int32))
            ends = pa.array(np.cumsum([0, *map(len, ids)]), pa.int32())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(ends, pa.array(np.concatenate(ids))), pa.ListArray.from_arrays(ends, pa.array(np.concatenate(counts)))], names=["label", "ids", "counts"])

    return work


def chosen_features(feature: np.ndarray, down: np.ndarray, up: np.ndarray, n0: int, n1: int, most: int, floor: float) -> np.ndarray:
    """Features whose presence sets the `n1` positives apart from the `n0` unlabelled, by a two-proportion z score."""
    n0, n1 = max(n0, 1), max(n1, 1)
    rate = (up + down) / (n1 + n0)
    z = (up / n1 - down / n0) / np.sqrt(np.maximum(rate * (1 - rate), 1e-12) * (1 / n1 + 1 / n0))
    keep = np.flatnonzero((z > floor) & (up >= 3))
    return np.sort(feature[keep[np.lexsort((feature[keep], -z[keep]))[:most]]])


def risk(score: np.ndarray, label: np.ndarray, prior: float) -> tuple[float, float, np.ndarray]:
    """(weighted risk on positives, corrected risk on clean text, slope by score) with the logistic loss.

    The slope is that of the sum of both while the clean part is not negative, and
    against the clean part alone otherwise.
    """
    positive, unlabelled = label == 1, label == 0
    n1, n0 = max(1, positive.sum()), max(1, unlabelled.sum())
    p = 1 / (1 + np.exp(-np.clip(score, -30, 30)))
    as_clean = np.logaddexp(0, score)  # the loss as clean; as toxic it is less by the score
    clean = as_clean[unlabelled].sum() / n0 - prior * as_clean[positive].sum() / n1
    slope = np.zeros(len(label))
    if clean >= 0:
        slope[positive] = -prior / n1
        slope[unlabelled] = p[unlabelled] / n0
    else:
        slope[positive] = prior * p[positive] / n1
        slope[unlabelled] = -p[unlabelled] / n0
    return prior * (as_clean - score)[positive].sum() / n1, clean, slope


def train(label, rows, at, counts, size: int, prior: float, steps: int = 400, rate: float = 0.03, penalty: float = 0.3):
    """(weights, bias) minimising the non-negative risk with the logistic loss, by Adam on the full sample; weights decay the less, the more positives there are."""
    decay = penalty / max(1, (label == 1).sum())
    value = np.log1p(counts)
    w, b = np.zeros(size), -1.0
    m, v = np.zeros(size + 1), np.zeros(size + 1)
    for step in range(1, steps + 1):
        s = np.bincount(rows, value * w[at], minlength=len(label)) + b
        _, _, grad = risk(s, label, prior)
        g = np.append(np.bincount(at, value * grad[rows], minlength=size) + decay * w, grad.sum())
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        move = rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
        w -= move[:-1]
        b -= move[-1]
    return w, float(b)


def scorer(keep, weights, bias):
    """Texts -> probability; long texts pass in slices, each distinct word is looked up once."""

    def work(batches):
        kit = Subwords(LENGTHS, BUCKETS)
        table = np.full(BUCKETS, -1, np.int32)
        table[keep] = np.arange(len(keep))
        for batch in slices(batches, 2):
            doc, number, word, feature, size = document_words(kit, batch, 2)
            slot = table[feature]
            hit = slot >= 0
            word, slot = word[hit], slot[hit]
            used = np.unique(word * max(len(keep), 1) + slot)  # a feature counts once per word
            word, slot = used // max(len(keep), 1), used % max(len(keep), 1)
            first = np.searchsorted(word, np.arange(size + 1))
            many = (first[1:] - first[:-1])[number]
            flat_at = np.repeat(first[:-1][number] - np.concatenate([[0], np.cumsum(many)[:-1]]) if len(many) else many, many) + np.arange(many.sum())
            pair, n = np.unique(np.repeat(doc, many) * max(len(keep), 1) + slot[flat_at], return_counts=True)
            s = bias + np.bincount(pair // max(len(keep), 1), np.log1p(n) * weights[pair % max(len(keep), 1)] if len(pair) else None, minlength=batch.num_rows)
            p = 1 / (1 + np.exp(-np.clip(s, -30, 30)))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(p), pa.array((p >= 0.5).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    return work


def toxicity_scores(docs: DataFrame, labels: DataFrame, label: str = "toxic", folds: int = 5, rest: int = 0, positives: int = 3000, unlabelled: int = 6000, most: int = 20_000, floor: float = 5.0) -> DataFrame:
    """doc_id, held_out, score (0 to 1), predicted (score >= 0.5) of every row of `docs` (doc_id, text).

    Learns from confirmed toxic documents whose crc32(doc_id as text) modulo `folds` is not `rest`
    and from unlabelled text drawn from all rows of those folds. `positives` and `unlabelled` bound the
    sample (fixed by a hash of the id); at most `most` features with a z score over `floor` carry weight; the class prior is the toxic share among all labelled rows it may use.

    Defined cases: null and empty texts get the score of a text without words; a null doc_id is
    scored, never learnt from; repeated rows are scored each; without positives every score is 0;
    empty tables give no rows; further columns are ignored.
    """
    small_batches(docs.sparkSession)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    allowed = ~held_out(F.col("doc_id"), folds, rest) & F.col("doc_id").isNotNull()
    known = one_label(labels, label).where(allowed)
    sums = known.agg(F.count(F.lit(1)).alias("n"), F.sum("label").alias("pos")).first()
    total = docs.where(allowed).count()
    marked = held_out(F.col("doc_id"), folds, rest).alias("held_out")
    if not sums.n or not sums.pos:
        return texts.select("doc_id", marked, F.lit(0.0).alias("score"), F.lit(0).alias("predicted"))
    confirmed = known.where("label = 1").where(share_below(F.col("doc_id"), positives / sums.pos)).select("doc_id", F.lit(1).alias("label"))
    drawn = docs.select(F.col("doc_id").cast("long").alias("doc_id")).where(allowed).where(share_below(F.hash("doc_id"), unlabelled / max(1, total)))
    picked = materialize(confirmed.unionByName(drawn.distinct().withColumn("label", F.lit(0))), "toxicity-sample")
    # bounded by the two parameters, so the ids may be sent to every task, and the texts kept once for two passes
    sample = materialize(texts.join(F.broadcast(picked), "doc_id").select("label", "text"), "toxicity-texts")
    counts = sample.mapInArrow(count_features, "feature long, clear long, positive long").groupBy("feature").agg(F.sum("clear").alias("clear"), F.sum("positive").alias("positive"))
    # at most one row per feature bucket
    held = counts.where("positive >= 3").toPandas()
    sizes = {r["label"]: r["count"] for r in sample.groupBy("label").count().collect()}
    keep = chosen_features(held["feature"].to_numpy(np.int64), held["clear"].to_numpy(float), held["positive"].to_numpy(float), sizes.get(0, 0), sizes.get(1, 0), most, floor)
    got = sample.mapInArrow(sparse_rows(keep), "label int, ids array<int>, counts array<int>").toArrow()
    column = got["ids"].combine_chunks()
    mark = got["label"].to_numpy()
    rows = np.repeat(np.arange(len(mark)), np.diff(column.offsets.to_numpy()))
    w, b = train(mark, rows, column.flatten().to_numpy(), got["counts"].combine_chunks().flatten().to_numpy(), len(keep), prior=sums.pos / sums.n)
    return texts.select("doc_id", marked, "text").mapInArrow(scorer(keep, w, b), "doc_id long, held_out boolean, score double, predicted int")
