"""Quality classifier: random Fourier features on document statistics, ridge, isotonic calibration.

One pass over the texts reduces each document to a few dozen statistics. Random cosines of
the scaled statistics approximate a Gaussian kernel; each partition sums its part of the
normal equations, the sums are added up in a tree, and one small system is solved. The
ridge score is made a probability by isotonic regression on rows kept apart for it.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.llm.kit import materialize, ship, small_batches
from frontier.llm.labelled import held_out, one_label
from frontier.llm.textkit import SPACES, WordScanner, flat, slices

ship(__name__)

#: Bytes counted together as one statistic each.
CLASSES = {"upper": range(65, 91), "lower": range(97, 123), "digit": range(48, 58), "stop": b".?", "pause": b",;:", "bang": b"!", "symbol": b"#$%&*@^~+=<>\\/_", "bar": b"|", "bracket": b"()[]{}\"'`-", "line": b"\n", "blank": b" \t", "wide": range(128, 256)}
STATISTICS = [*CLASSES, "log_words", "word_length", "word_spread", "distinct", "top_word", "distinct_pairs", "log_lines", "distinct_lines", "line_words", "longest_word"]


def repeated(hashes: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Share of distinct values and share of the commonest value in each document (1 and 0 if it has none)."""
    kinds, top = np.ones(len(first) - 1), np.zeros(len(first) - 1)
    for d, (a, b) in enumerate(zip(first[:-1].tolist(), first[1:].tolist())):
        if b - a > 1:
            s = np.sort(hashes[a:b])
            cuts = np.flatnonzero(np.concatenate([[True], s[1:] != s[:-1]]))
            kinds[d] = len(cuts) / (b - a)
            top[d] = np.diff(np.append(cuts, b - a)).max() / (b - a)
        elif b > a:
            top[d] = 1.0
    return kinds, top


def statistics(batches):
    """Batches (doc_id, text) -> (doc_id, stats): bounded numbers, zeros where a text has nothing to measure."""
    words_of, lines_of = WordScanner(SPACES), WordScanner([10])
    table = np.zeros(256, np.int64)
    for k, codes in enumerate(CLASSES.values()):
        table[list(codes)] = k + 1
    for batch in slices(batches, 1):
        data, bounds = flat(batch.column(1))
        n = len(bounds) - 1
        size = np.maximum(np.diff(bounds), 1)
        kind = table[data]
        counts = np.bincount(kind + np.repeat(np.arange(n), np.diff(bounds)) * (len(CLASSES) + 1), minlength=n * (len(CLASSES) + 1)).reshape(n, -1)
        starts, ends, words, first = words_of.scan(data, bounds)
        _, _, lines, line_first = lines_of.scan(data, bounds)
        n_words, n_lines = np.diff(first), np.diff(line_first)
        length = np.minimum(ends - starts, 1000).astype(float)
        sums = np.concatenate([[0.0], np.cumsum(length)])
        squares = np.concatenate([[0.0], np.cumsum(length * length)])
        some = np.maximum(n_words, 1)
        mean = (sums[first[1:]] - sums[first[:-1]]) / some
        spread = np.sqrt(np.maximum((squares[first[1:]] - squares[first[:-1]]) / some - mean * mean, 0))
        longest = np.zeros(n)
        if len(length):
            full = np.flatnonzero(n_words)
            longest[full] = np.maximum.reduceat(length, first[:-1][full])
        distinct, top = repeated(words, first)
        pair = words[:-1] * np.uint64(0x9FB21C651E98DF25) + words[1:] if len(words) > 1 else words[:0]
        pairs, _ = repeated(pair, np.minimum(first, len(pair)))
        kinds, _ = repeated(lines, line_first)
        stats = np.column_stack(
            [counts[:, 1:] / size[:, None], np.log1p(n_words), mean, spread, distinct, top, pairs, np.log1p(n_lines), kinds, np.log1p(n_words / np.maximum(n_lines, 1)), np.log1p(longest)]
        )
        flat_stats = pa.array(stats.astype(np.float32).ravel())
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * stats.shape[1]), flat_stats)], names=["doc_id", "stats"])


def matrix(column: pa.Array) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).astype(float).reshape(len(column), -1)


class Cosines:
    """Random Fourier features of scaled statistics; `parts` holds plain arrays."""

    def __init__(self, mean, scale, width: int, gamma: float, seed: int):
        rng = np.random.default_rng(seed)
        self.mean, self.scale = mean, scale
        self.freq = rng.normal(0, np.sqrt(2 * gamma), (len(mean), width))
        self.phase = rng.uniform(0, 2 * np.pi, width)

    def __call__(self, x: np.ndarray) -> np.ndarray:
        scaled = np.clip((x - self.mean) / self.scale, -6, 6)
        z = np.cos(scaled @ self.freq + self.phase) * np.sqrt(2 / len(self.phase))
        return np.column_stack([z, scaled / 10, np.ones(len(x))])


def normal_equations(cosines):
    """Partition-wise sums of Z'Z and Z'y as one packed row."""

    def work(batches):
        total = None
        for batch in batches:
            if batch.num_rows:
                z, y = cosines(matrix(batch.column("stats"))), batch.column("label").to_numpy().astype(float)
                add = np.column_stack([z.T @ z, z.T @ y])
                total = add if total is None else total + add
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], names=["part"])

    return work


def add_up(batches):
    total = None
    for batch in batches:
        for part in batch.column(0):
            add = np.frombuffer(part.as_py())
            total = add if total is None else total + add
    if total is not None:
        yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], names=["part"])


def raw_scores(cosines, beta):
    def work(batches):
        for batch in batches:
            s = cosines(matrix(batch.column("stats"))) @ beta
            names = [n for n in batch.schema.names if n != "stats"]
            yield pa.RecordBatch.from_arrays([*(batch.column(n) for n in names), pa.array(s, pa.float64())], names=[*names, "raw"])

    return work


def isotonic(x: np.ndarray, y: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators: knots of the best non-decreasing fit of y on sorted x."""
    blocks: list[list[float]] = []
    for a, b, c in zip(x, y, w):
        blocks.append([b, c, a * c])
        while len(blocks) > 1 and blocks[-2][0] >= blocks[-1][0]:
            b2, b1 = blocks.pop(), blocks.pop()
            blocks.append([(b1[0] * b1[1] + b2[0] * b2[1]) / (b1[1] + b2[1]), b1[1] + b2[1], b1[2] + b2[2]])
    return np.array([b[2] / b[1] for b in blocks]), np.array([b[0] for b in blocks])


def quality_scores(docs: DataFrame, labels: DataFrame, label: str = "quality", folds: int = 3, rest: int = 1, width: int = 256, gamma: float = 0.02, ridge: float = 1e-3, bins: int = 2000) -> DataFrame:
    """doc_id, held_out, score (0 to 1), predicted (score >= 0.5) of every row of `docs` (doc_id, text).

    Labels are learnt from rows whose crc32(doc_id as text) modulo `folds` is not `rest`; a fifth of
    those only calibrates. All labelled rows are used: what reaches the driver is one sum of fixed
    size and `bins` counts.

    Defined cases: null and empty texts are scored by their (zero) statistics; a null doc_id is scored
    and never learnt from; repeated rows are scored each; with no usable label every score is 0.5,
    with labels of one kind it is that label; empty tables give no rows; further columns are ignored.
    """
    small_batches(docs.sparkSession)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    stats = materialize(texts.mapInArrow(statistics, "doc_id long, stats array<float>"), "quality-stats")
    known = stats.where(~held_out(F.col("doc_id"), folds, rest)).join(one_label(labels, label), "doc_id")
    known = materialize(known.withColumn("calibrates", F.pmod(F.xxhash64("doc_id"), F.lit(5)) == 0), "quality-known")
    size = len(STATISTICS)
    sums = known.agg(F.count(F.lit(1)).alias("n"), F.avg("label").alias("y"), *(f(F.col("stats")[k]).alias(f"{f.__name__}{k}") for k in range(size) for f in (F.avg, F.stddev_pop))).first()
    out = stats.select("doc_id", held_out(F.col("doc_id"), folds, rest).alias("held_out"), "stats")
    if not sums.n or sums.y in (0.0, 1.0):
        score = F.lit(0.5 if not sums.n else sums.y)
        return out.select("doc_id", "held_out", score.alias("score"), (score >= 0.5).cast("int").alias("predicted"))
    scale = np.array([sums[f"stddev_pop{k}"] for k in range(size)])
    cosines = Cosines(np.array([sums[f"avg{k}"] for k in range(size)]), np.where(scale > 1e-6, scale, 1.0), width, gamma, seed=11)
    learnt = known.where("not calibrates")
    parts = learnt.select("stats", "label").mapInArrow(normal_equations(cosines), "part binary")
    total = np.sum([np.frombuffer(r.part) for r in parts.repartition(8).mapInArrow(add_up, "part binary").collect()], axis=0)
    if not np.ndim(total):  # a handful of rows may all fall to calibration
        total = np.sum([np.frombuffer(r.part) for r in known.select("stats", "label").mapInArrow(normal_equations(cosines), "part binary").repartition(8).mapInArrow(add_up, "part binary").collect()], axis=0)
    side = width + size + 1
    total = total.reshape(side, side + 1)
    beta = np.linalg.solve(total[:, :-1] + ridge * max(1.0, total[-1, -2]) * np.eye(side) / side, total[:, -1])
    apart = known.where("calibrates") if sums.n > 50 else known
    binned = apart.select("label", "stats").mapInArrow(raw_scores(cosines, beta), "label int, raw double").groupBy(F.floor(F.col("raw") * bins / 4).alias("bin")).agg(F.count(F.lit(1)).alias("n"), F.avg("label").alias("y"), F.avg("raw").alias("x"))
    points = sorted((r.x, r.y, r.n) for r in binned.collect())
    knots, level = isotonic(*(np.array(c, float) for c in zip(*points)))
    return out.mapInArrow(calibrated(cosines, beta, knots, level), "doc_id long, held_out boolean, score double, predicted int")


def calibrated(cosines, beta, knots, level):
    """Statistics -> ridge scores -> probabilities, linear between isotonic blocks."""

    def work(batches):
        for batch in batches:
            p = np.clip(np.interp(cosines(matrix(batch.column("stats"))) @ beta, knots, level), 0.0, 1.0)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(p), pa.array((p >= 0.5).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    return work


def drop_low_quality(docs: DataFrame, labels: DataFrame, **how) -> DataFrame:
    """The rows of `docs` not predicted 0; columns unchanged. A row without an id stays."""
    lost = quality_scores(docs, labels, **how).where("predicted = 0").select("doc_id").distinct()
    return docs.join(materialize(lost, "quality-lost"), "doc_id", "left_anti").select(*docs.columns)
