"""Measures of cost and of result quality."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from frontier.functions.kernels import dominated_mask


class Recorder:
    """Listens to a session: when each point came, how long the worklist was, whether a point was ever taken back."""

    def __init__(self):
        self.begun = time.perf_counter()
        self.curve: list[tuple[float, int]] = []
        self.boxes: list[int] = []

    def hit(self, session, hit) -> None:
        self.curve.append((time.perf_counter() - self.begun, len(session.emitted)))

    def step(self, session) -> None:
        self.boxes.append(len(session.work))

    def seconds_to(self, k: int) -> float | None:
        return next((t for t, n in self.curve if n >= k), None)

    def rate(self) -> float:
        return self.curve[-1][1] / max(self.curve[-1][0], 1e-9) if self.curve else 0.0


def report(spark: SparkSession, recorder: Recorder, session, config: str = "") -> DataFrame:
    """(metric, value, config) of a session and its recorder."""
    values = {**session.stats(), "seconds_to_10": recorder.seconds_to(10), "seconds_to_100": recorder.seconds_to(100), "rate": recorder.rate(), "react_seconds": min(session.reactions, default=None)}
    return spark.createDataFrame([(m, float(v) if v is not None else None, config) for m, v in values.items()], "metric string, value double, config string")


def rows_before(emitted: np.ndarray, target: np.ndarray) -> int:
    """How many points came before the one the user wanted."""
    at = np.flatnonzero((emitted == target).all(axis=1))
    return int(at[0]) if len(at) else len(emitted)


def balanced_point(full: np.ndarray) -> np.ndarray:
    """The frontier point whose worst scaled key is best: a user's row that is good in all dimensions."""
    span = np.where(np.ptp(full, axis=0) > 0, np.ptp(full, axis=0), 1.0)
    return full[((full - full.min(axis=0)) / span).max(axis=1).argmin()]


def coverage(first: np.ndarray, full: np.ndarray) -> dict[str, float]:
    """Of the first points against the full frontier: covering radius, share of extreme rows, spread of ranks.

    The radius is the largest distance from a frontier point to the nearest of the first ones, in
    scaled keys; a row is extreme if it is among the best hundredth in exactly one dimension.
    """
    span = np.where(np.ptp(full, axis=0) > 0, np.ptp(full, axis=0), 1.0)
    a, b = (first - full.min(axis=0)) / span, (full - full.min(axis=0)) / span
    radius = max(float(np.sqrt(((a - p) ** 2).sum(axis=1)).min()) for p in b)
    best = (a <= np.quantile(b, 0.01, axis=0)).sum(axis=1) == 1
    ranks = np.stack([np.searchsorted(np.sort(b[:, i]), a[:, i]) / max(1, len(b) - 1) for i in range(b.shape[1])])
    return {"covering_radius": radius, "extreme_share": float(best.mean()), "rank_spread": float(ranks.std(axis=1).mean())}


def errors_vs_exact(found: DataFrame, exact: DataFrame) -> dict[str, float]:
    """False positives and negatives of an approximate result, with precision and recall (rows as sets)."""
    wrong, lost = found.exceptAll(exact).count(), exact.exceptAll(found).count()
    right = found.count() - wrong
    return {"false_positives": wrong, "false_negatives": lost, "precision": right / max(1, right + wrong), "recall": right / max(1, right + lost)}


def prefix_sound(emitted: np.ndarray, full: np.ndarray) -> bool:
    """Whether no emitted point is dominated by the full frontier: nothing is ever taken back."""
    return not dominated_mask(emitted, full).any()


def scale_ratio(small_seconds: float, large_seconds: float) -> float:
    return large_seconds / max(small_seconds, 1e-9)
