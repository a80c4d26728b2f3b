"""Nearest points of the best corner, in the whole space or inside boxes."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from frontier.functions.kernels import to_matrix
from frontier.functions.prefs import Distance, PreferenceSpec, Sum, bounds, fetch, key_rows, order_key, size_and_bounds, with_keys
from frontier.operators.batch import undominated
from frontier.operators.boxes import Box, in_box
from frontier.operators.points import materialize

#: Boxes answered by one aggregate; each is one conditional minimum of the same scan.
BOXES_A_JOB = 64


def nearest(df: DataFrame, spec: PreferenceSpec, f: Distance | None = None, where: str | None = None) -> DataFrame:
    """The row nearest to the best corner (ties by the keys); always a frontier row."""
    return nearest_k(df, spec, 1, f, where)


def nearest_k(df: DataFrame, spec: PreferenceSpec, k: int, f: Distance | None = None, where: str | None = None) -> DataFrame:
    """The k rows of least distance, dominated ones included (a top-k, not a frontier). Copies come in the order of their other columns."""
    df = df.where(where) if where else df
    lo, hi = bounds(df, spec)
    rest = [f"`{c.name}`" for c in df.schema if not isinstance(c.dataType, (T.MapType, T.VariantType))]
    return with_keys(df, spec).orderBy(order_key(f or Sum(), spec, lo, hi), *rest).limit(k).select(*df.columns)


top_n = nearest_k


def nearest_in_box(df: DataFrame, spec: PreferenceSpec, box: Box, f: Distance | None = None) -> DataFrame:
    """The nearest point inside a box with all its copies; no rows if the box is empty."""
    lo, hi = bounds(df, spec)
    hit = key_rows(df, spec).where(in_box(box, spec)).agg(F.min(order_key(f or Sum(), spec, lo, hi)).alias("best")).where("best is not null")
    return fetch(df, spec, hit.select(*(F.col(f"best.{k}").alias(k) for k in spec.keys)))


def nearest_in_boxes(keys: DataFrame, spec: PreferenceSpec, boxes: Sequence[Box], f: Distance, lo, hi) -> list[tuple[float, ...] | None]:
    """The nearest key of every box, in one scan per 64 boxes: no shuffle by key, one row per task moves."""
    out: list[tuple[float, ...] | None] = []
    key = order_key(f, spec, lo, hi)
    for a in range(0, len(boxes), BOXES_A_JOB):
        part = boxes[a : a + BOXES_A_JOB]
        row = keys.agg(*(F.min(F.when(in_box(b, spec), key)).alias(f"b{i}") for i, b in enumerate(part))).first()
        out += [tuple(float(x) for x in r[1:]) if r is not None else None for r in row]
    return out


class SparkSearcher:
    """Searches by aggregates over the key columns, which stay cached on the executors."""

    def __init__(self, keys: DataFrame, spec: PreferenceSpec, lo, hi):
        self.keys, self.spec, self.lo, self.hi = keys.persist(), spec, lo, hi
        self.searches = self.rows_read = self.jobs = 0

    def prefer(self, f: Distance) -> None:
        self.f = f

    def search(self, boxes: Sequence[Box]) -> list[tuple[float, ...] | None]:
        self.searches += len(boxes)
        self.jobs += -(-len(boxes) // BOXES_A_JOB)
        return nearest_in_boxes(self.keys, self.spec, boxes, self.f, self.lo, self.hi)

    def close(self) -> None:
        self.keys.unpersist()


class LocalSearcher:
    """Searches over keys held once on the driver, for tables of a checked size: sorted by distance, scanned until a box matches."""

    def __init__(self, keys: np.ndarray, spec: PreferenceSpec, lo, hi):
        self.keys, self.spec, self.lo, self.hi = keys, spec, lo, hi
        self.searches = self.rows_read = self.jobs = 0

    def prefer(self, f: Distance) -> None:
        far = f.rows(self.keys, self.lo, self.hi)
        order = np.lexsort([*self.keys.T[::-1], far])
        self.keys = self.keys[order]
        self.columns = [np.ascontiguousarray(c) for c in self.keys.T]

    def search(self, boxes: Sequence[Box]) -> list[tuple[float, ...] | None]:
        self.searches += len(boxes)
        return [self._one(b) for b in boxes]

    def _one(self, box: Box):
        at, size, n = 0, 512, len(self.keys)
        tests = [(i, h) for i, h in enumerate(box.hi) if h != float("inf")]
        lows = [(i, v) for i, v in enumerate(box.lo or ()) if v != float("-inf")]
        while at < n:
            end = min(n, at + size)
            ok = np.ones(end - at, bool)
            for i, h in tests:
                ok &= self.columns[i][at:end] < h
            for i, v in lows:
                ok &= self.columns[i][at:end] >= v
            self.rows_read += end - at
            first = int(ok.argmax())
            if ok[first]:
                return tuple(self.keys[at + first].tolist())
            at, size = end, size * 4
        return None

    def close(self) -> None:
        pass


def make_searcher(df: DataFrame, spec: PreferenceSpec, local_values: int = 16_000_000):
    """A local searcher if the keys number at most `local_values` doubles (checked by a count), else one on the cluster.

    Of more keys those that another one of their partition, or a strong row, dominates are left out first: the
    dominator lies in every box below which they lie, and nearer, so no search ends at them.
    """
    rows, lo, hi = size_and_bounds(df, spec)
    keys = key_rows(df, spec).select(*spec.keys)
    if rows * spec.d > local_values:
        keys = materialize(undominated(keys, spec), "candidates")
        rows = keys.count()
    if rows * spec.d <= local_values:
        return LocalSearcher(to_matrix(keys, spec.d), spec, lo, hi)
    return SparkSearcher(keys, spec, lo, hi)
