"""Language identification: averaged hashed subword embeddings under a linear softmax.

A text is the mean of the embeddings of its subwords (byte n-grams of its words and the
words themselves). Embeddings and softmax are trained together by stochastic gradient
descent in numpy on a bounded sample of labelled documents. Since both layers are linear,
each bucket is folded into one score per language for prediction, and distinct words are
looked up once per slice. A temperature fitted on texts kept apart calibrates the
probabilities, and the lowest probability that keeps the wanted precision there is the
bound for rejection.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.llm.kit import ship, small_batches
from frontier.llm.labelled import held_out
from frontier.llm.subword import Subwords
from frontier.llm.textkit import flat, slices

ship(__name__)

LENGTHS, BUCKETS = (2, 3, 4), 1 << 17


def sparse_means(batches):
    """(language, apart, text) -> subword ids with their share of the text's subwords."""
    kit = Subwords(LENGTHS, BUCKETS)
    for batch in slices(batches, 2, 1_000_000):
        data, bounds = flat(batch.column(2))
        of_word, doc, starts, ends, hashes = kit.distinct(data, bounds)
        word, feature = kit.features(data, starts, ends, hashes)
        order = np.argsort(word, kind="stable")
        feature, first = feature[order], np.searchsorted(word[order], np.arange(len(starts) + 1))
        border = np.searchsorted(doc, np.arange(batch.num_rows + 1))
        ids, shares = [], []
        for d in range(batch.num_rows):
            kinds, times = np.unique(of_word[border[d] : border[d + 1]], return_counts=True)
            weight = np.repeat(times, first[kinds + 1] - first[kinds]) if len(kinds) else times
            found = np.concatenate([feature[first[k] : first[k + 1]] for k in kinds] or [np.zeros(0, np.int64)])
            kept, slot = np.unique(found, return_inverse=True)
            share = np.bincount(slot, weight, minlength=len(kept)) / max(1, weight.sum())
            ids.append(kept.astype(np.int32))
            shares.append(share.astype(np.float32))
        edge = pa.array(np.cumsum([0, *map(len, ids)]), pa.int32())
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.ListArray.from_arrays(edge, pa.array(np.concatenate(ids))), pa.ListArray.from_arrays(edge, pa.array(np.concatenate(shares)))], names=["language", "apart", "ids", "shares"])


def softmax(x: np.ndarray) -> np.ndarray:
    e = np.exp(x - x.max(axis=1, keepdims=True))
    return e / e.sum(axis=1, keepdims=True)


def train(goal: np.ndarray, edge: np.ndarray, ids: np.ndarray, shares: np.ndarray, kinds: int, dim: int, epochs: int, rate: float, seed: int = 3):
    """(bucket scores, bias) of the trained model: embeddings times softmax weights."""
    rng = np.random.default_rng(seed)
    embed = rng.uniform(-1 / dim, 1 / dim, (BUCKETS, dim))
    weight, bias = rng.normal(0, 0.1, (dim, kinds)), np.zeros(kinds)
    balance = len(goal) / (kinds * np.maximum(np.bincount(goal, minlength=kinds), 1))
    for epoch in range(epochs):
        step = rate * (1 - epoch / epochs)
        for at in np.array_split(rng.permutation(len(goal)), max(1, len(goal) // 16)):
            take = np.concatenate([np.arange(edge[d], edge[d + 1]) for d in at])
            own = np.repeat(np.arange(len(at)), edge[at + 1] - edge[at])
            b, s = ids[take], shares[take][:, None]
            mean = np.zeros((len(at), dim))
            np.add.at(mean, own, embed[b] * s)
            err = softmax(mean @ weight + bias)
            err[np.arange(len(at)), goal[at]] -= 1
            err *= balance[goal[at]][:, None] / len(at) * 16
            back = err @ weight.T
            weight -= step * 0.1 * mean.T @ err
            bias -= step * 0.01 * err.sum(axis=0)
            np.add.at(embed, b, -step * s * back[own])
    return embed @ weight, bias


def temperature(logits: np.ndarray, goal: np.ndarray) -> float:
    """The factor on the logits with the least log loss, from a grid."""
    grid = np.geomspace(0.05, 20, 61)
    loss = [-np.log(np.maximum(softmax(logits * t)[np.arange(len(goal)), goal], 1e-12)).mean() for t in grid]
    return float(grid[int(np.argmin(loss))])


def rejection_bound(confidence: np.ndarray, right: np.ndarray, precision: float) -> float:
    """Least confidence from which on predictions reach the wanted precision."""
    order = np.argsort(-confidence, kind="stable")
    good = np.cumsum(right[order]) / np.arange(1, len(order) + 1) >= precision
    return float(confidence[order[np.flatnonzero(good)[-1]]]) if good.any() else 1.0


def predictor(names, scores, bias, heat, bound):
    def work(batches):
        kit = Subwords(LENGTHS, BUCKETS)
        kinds = len(names)
        for batch in slices(batches, 2):
            data, bounds = flat(batch.column(2))
            of_word, doc, starts, ends, hashes = kit.distinct(data, bounds)
            word, feature = kit.features(data, starts, ends, hashes)
            parts = np.bincount(word, minlength=len(starts))[of_word]
            total = np.bincount(doc, parts, minlength=batch.num_rows)
            logits = np.empty((batch.num_rows, kinds))
            for k in range(kinds):
                per_word = np.bincount(word, scores[feature, k], minlength=len(starts))
                logits[:, k] = np.bincount(doc, per_word[of_word], minlength=batch.num_rows) / np.maximum(total, 1) + bias[k]
            p = softmax(logits * heat)
            best = p.argmax(axis=1)
            ascii_letter = ((data | 32) >= 97) & ((data | 32) <= 122)
            some = np.concatenate([[0], np.cumsum(ascii_letter)])
            some = some[bounds[1:]] > some[bounds[:-1]]
            for d in np.flatnonzero(~some):
                text = batch.column(2)[int(d)].as_py()
                some[d] = text is not None and any(map(str.isalpha, text))
            score = np.where(some, p[np.arange(len(best)), best], 0.0)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array([names[b] if s else "und" for b, s in zip(best, some)], pa.string()), pa.array(score), pa.array(some & (score >= bound))],
                names=["doc_id", "held_out", "lang_pred", "score", "accepted"],
            )

    return work


#: One model holds a column of scores for each language.
MOST_LANGUAGES = 1000


def languages(docs: DataFrame, folds: int = 5, rest: int = 0, per_language: int = 500, dim: int = 16, epochs: int = 5, rate: float = 8.0, precision: float = 0.99) -> DataFrame:
    """doc_id, held_out, lang_pred, score, accepted of every row of `docs` (doc_id, text, lang).

    Learns from rows with a lang whose crc32(doc_id as text) modulo `folds` is not `rest`, at most
    about `per_language` whole documents of each language (fixed by a hash of the id); a quarter of
    them only calibrates. `accepted` is false where the calibrated score is below the bound for
    `precision`; lang_pred is given all the same.

    More than MOST_LANGUAGES values of lang are refused, as the model would not fit.

    Defined cases: lang_pred is `und` and score 0 if the text is null or has no letter, or if there
    is nothing to learn from; a null doc_id is predicted, never learnt from; repeated rows are
    predicted each; empty tables give no rows; further columns are ignored.
    """
    small_batches(docs.sparkSession)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    out = texts.select("doc_id", held_out(F.col("doc_id"), folds, rest).alias("held_out"), "text")
    learn = texts.where(~held_out(F.col("doc_id"), folds, rest) & F.col("doc_id").isNotNull() & F.col("lang").isNotNull())
    sizes = {r.lang: r.n for r in learn.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).limit(MOST_LANGUAGES + 1).collect()}
    if len(sizes) > MOST_LANGUAGES:
        raise ValueError(f"more than {MOST_LANGUAGES} values of lang to learn: the model holds a column for each and none is left out")
    if not sizes:
        return out.select("doc_id", "held_out", F.lit("und").alias("lang_pred"), F.lit(0.0).alias("score"), F.lit(False).alias("accepted"))
    names = sorted(sizes)
    share = F.element_at(F.create_map(*(F.lit(x) for n in names for x in (n, float(per_language / sizes[n])))), F.col("lang"))
    picked = F.pmod(F.xxhash64(F.col("doc_id"), F.lit(20)), F.lit(1 << 30)) < share * float(1 << 30)
    sample = learn.where(picked).select("lang", (F.pmod(F.xxhash64("doc_id"), F.lit(4)) == 0).alias("apart"), "text")
    got = sample.mapInArrow(sparse_means, "language string, apart boolean, ids array<int>, shares array<float>").toArrow()
    number = {n: k for k, n in enumerate(names)}
    goal = np.array([number[x] for x in got["language"].to_pylist()], np.int64)
    apart = got["apart"].to_numpy(zero_copy_only=False).astype(bool) if len(goal) > 40 * len(names) else np.zeros(len(goal), bool)
    column = got["ids"].combine_chunks()
    edge, ids = column.offsets.to_numpy().astype(np.int64), column.flatten().to_numpy()
    shares = got["shares"].combine_chunks().flatten().to_numpy().astype(float)
    rows = np.flatnonzero(~apart)
    take = np.concatenate([np.arange(edge[r], edge[r + 1]) for r in rows])
    own_edge = np.concatenate([[0], np.cumsum(edge[rows + 1] - edge[rows])])
    scores, bias = train(goal[rows], own_edge, ids[take], shares[take], len(names), dim, epochs, rate)
    test = np.flatnonzero(apart) if apart.any() else rows
    logits = np.array([(scores[ids[edge[r] : edge[r + 1]]] * shares[edge[r] : edge[r + 1], None]).sum(axis=0) + bias for r in test])
    heat = temperature(logits, goal[test])
    p = softmax(logits * heat)
    bound = rejection_bound(p.max(axis=1), p.argmax(axis=1) == goal[test], precision)
    return out.mapInArrow(predictor(names, scores, bias, heat, bound), "doc_id long, held_out boolean, lang_pred string, score double, accepted boolean")
