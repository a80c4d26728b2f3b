"""Corner boxes: all points strictly below an upper corner (and, for orthants, at or above a lower one)."""

from __future__ import annotations

import bisect
import itertools
from collections.abc import Sequence
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from frontier.functions.prefs import PreferenceSpec, literal

INF = float("inf")
SLOTS = 64  # boxes in a block of the worklist
_numbers = itertools.count(1)


@dataclass(frozen=True)
class Box:
    hi: tuple[float, ...]
    lo: tuple[float, ...] | None = None
    ancestors: frozenset[int] = frozenset()
    born_of: tuple[float, ...] | None = None
    dim: int = -1
    number: int = field(default_factory=lambda: next(_numbers), compare=False)

    @property
    def depth(self) -> int:
        return len(self.ancestors)


def whole(d: int) -> Box:
    return Box((INF,) * d)


def contains(box: Box, row: Sequence[float]) -> bool:
    return all(v < h or h == INF and v == INF for v, h in zip(row, box.hi)) and (box.lo is None or all(v >= low for v, low in zip(row, box.lo)))


def split(box: Box, hit: Sequence[float]) -> list[Box]:
    """One child per dimension, its bound lowered to the hit: what the hit dominates lies in none of them."""
    line = box.ancestors | {box.number}
    return [Box((*box.hi[:i], hit[i], *box.hi[i + 1 :]), box.lo, line, tuple(hit), i) for i in range(len(hit))]


def split_orthants(box: Box, hit: Sequence[float]) -> list[Box]:
    """Disjoint children, one per set of dimensions that get better; none for "all better" (empty) and "none" (dominated)."""
    d = len(hit)
    low = box.lo or (-INF,) * d
    line = box.ancestors | {box.number}
    out = []
    for mask in range(1, (1 << d) - 1):
        better = [bool(mask >> i & 1) for i in range(d)]
        hi = tuple(min(hit[i], box.hi[i]) if b else box.hi[i] for i, b in enumerate(better))
        lo = tuple(low[i] if b else max(hit[i], low[i]) for i, b in enumerate(better))
        if all(a < b or b == INF for a, b in zip(lo, hi)):
            out.append(Box(hi, lo, line, tuple(hit), mask))
    return out


def merge_boxes(a: Box, b: Box) -> Box:
    """The smallest box over both; it descends from both for later checks."""
    return Box(tuple(map(max, a.hi, b.hi)), None, a.ancestors | b.ancestors | {a.number, b.number}, a.born_of, a.dim)


def covers(a: Box, b: Box) -> bool:
    """Whether b lies in a, so that b is redundant while a is live."""
    return all(x >= y for x, y in zip(a.hi, b.hi)) and a.lo is None


def related(a: Box, b: Box) -> bool:
    return a.number in b.ancestors or b.number in a.ancestors


def in_box(box: Box, spec: PreferenceSpec) -> Column:
    """The box as a filter on key columns: plain comparisons that reach the scan of a stored layout."""
    parts = [f"{k} < {literal(h)}" for k, h in zip(spec.keys, box.hi) if h != INF]
    parts += [f"{k} >= {literal(v)}" for k, v in zip(spec.keys, box.lo or ()) if v != -INF]
    return F.expr(" and ".join(parts) or "true")


# --- the same on tables of boxes (box_id, hi array<double>) --------------------------------


def boxes_table(spark, boxes: Sequence[Box]) -> DataFrame:
    return spark.createDataFrame([(b.number, [float(h) for h in b.hi]) for b in boxes], "box_id long, hi array<double>")


def inside(hi: str, point: str) -> Column:
    """Whether an array point lies strictly below an array corner (infinite bounds are open)."""
    pairs = F.zip_with(F.col(point), F.col(hi), lambda v, h: (v < h) | (h == F.lit(INF)))
    return F.forall(pairs, lambda x: x)


def split_df(boxes: DataFrame, hits: DataFrame) -> DataFrame:
    """Children of every box with its hit: boxes (box_id, hi), hits (box_id, point) -> (parent, dim, hi)."""
    both = boxes.join(hits, "box_id").withColumn("dim", F.explode(F.sequence(F.lit(0), F.size("hi") - 1)))
    lowered = F.transform(F.col("hi"), lambda h, i: F.when(i == F.col("dim"), F.element_at("point", F.col("dim") + 1)).otherwise(h))
    return both.select(F.col("box_id").alias("parent"), "dim", lowered.alias("hi"))


def merge_df(boxes: DataFrame, by: list[str]) -> DataFrame:
    """The component-wise maximum of the boxes of each group."""
    parts = boxes.select(*by, F.posexplode("hi").alias("i", "h")).groupBy(*by, "i").agg(F.max("h").alias("h"))
    return parts.groupBy(*by).agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "h"))), lambda x: x.h).alias("hi"))


def _thin(frames):
    """Batches of (box_id, hi) -> the same with `lost` set where a box of the same partition covers it; rows with gaps pass."""
    import pandas as pd

    ids, corners = np.zeros(0, np.int64), None
    for frame in frames:
        whole = np.array([h is not None and not pd.isna(np.asarray(h, float)).any() for h in frame["hi"]], bool) & frame["box_id"].notna().to_numpy()
        yield frame[~whole].assign(lost=False)
        frame = frame[whole]
        if not len(frame):
            continue
        new = np.stack([np.asarray(h, float) for h in frame["hi"]])
        ids = np.concatenate([ids, frame["box_id"].to_numpy(np.int64)])
        corners = new if corners is None else np.concatenate([corners, new])
        # the highest first: what covers a box has at least its sum, so few tests suffice for most
        order = np.argsort(-corners.sum(axis=1), kind="stable")
        ids, corners, alive = ids[order], corners[order], np.ones(len(ids), bool)
        for i in range(len(ids)):
            if alive[i]:
                alive &= ~((corners <= corners[i]).all(axis=1) & (ids != ids[i]) & ((corners < corners[i]).any(axis=1) | (ids > ids[i])))
        yield pd.DataFrame({"box_id": ids[~alive], "hi": list(corners[~alive]), "lost": True})
        ids, corners = ids[alive], corners[alive]
    if corners is not None:
        yield pd.DataFrame({"box_id": ids, "hi": list(corners), "lost": False})


def drop_covered_df(boxes: DataFrame, ranges: int = 32) -> DataFrame:
    from frontier.operators.points import materialize

    """Boxes (box_id, hi) not inside another one; of equal boxes the smallest id stays.

    A covering box has an upper corner at least as high in the first dimension, so the table is met
    in `ranges` quantile ranges of that bound: rivals go to their own range and all lower ones.
    Covering is transitive, so each partition first drops what it covers itself, and only the rest meets.
    """
    from frontier.operators.points import materialize

    thin = boxes.select(F.col("box_id").cast("long").alias("box_id"), F.col("hi").cast("array<double>").alias("hi")).mapInPandas(_thin, "box_id long, hi array<double>, lost boolean")
    thin = materialize(thin, "thin-boxes")
    first = F.element_at("hi", 1)
    cuts = sorted({c for c in thin.where("not lost").agg(F.percentile_approx(first, [i / ranges for i in range(1, ranges)], 10_000)).first()[0] or [] if c is not None and c != INF})
    above = F.lit(0)
    for c in cuts:
        above = above + F.when(first > F.lit(c), 1).otherwise(0)
    ranked = thin.where("not lost").withColumn("_r", above)
    rivals = ranked.select(F.col("box_id").alias("other"), F.col("hi").alias("high"), F.explode(F.sequence(F.lit(0), F.col("_r"))).alias("_r"))
    at_least = F.forall(F.zip_with("high", "hi", lambda a, b: a >= b), lambda x: x)
    equal = F.col("high") == F.col("hi")
    lost = ranked.join(rivals, "_r").where(at_least & (F.col("other") != F.col("box_id")) & (~equal | (F.col("other") < F.col("box_id"))))
    gone = lost.select("box_id").union(thin.where("lost").select("box_id")).distinct()
    return boxes.join(gone, "box_id", "left_anti")


class Worklist:
    """Live boxes in order of arrival, with their corners as a matrix for containment tests.

    order: fifo, lifo, best (nearest lower bound of the corner sum), random. index: none, sorted (a
    list by the first bound, kept in order as boxes come and go) or blocks (the highest corner of every 64
    boxes, raised as boxes come; blocks too low are passed over). Boxes beyond `spill_after` wait in
    tables of the shared folder; a table comes back when its turn comes or when its highest corner
    lies above a hit.
    """

    def __init__(self, order: str = "fifo", spill_after: int | None = None, index: str = "none", seed: int = 1, spark=None):
        self.order, self.spill_after, self.index, self.spark = order, spill_after, index, spark
        self.rng = np.random.default_rng(seed)
        self.live: dict[int, Box] = {}
        self.rows_at: dict[int, int] = {}  # box number -> row of the corner matrix
        self.slots: list[Box | None] = []
        self.matrix = np.zeros((0, 0))
        self.alive = np.zeros(0, bool)
        self.parked: list = []  # (path, number of boxes, highest corner)
        self.by_first: list[tuple[float, int]] = []  # index "sorted": (first bound, box number)
        self.tops = np.zeros((0, 0))  # index "blocks": highest corner of each block of rows
        self.first: list[int] = []
        self.clicked: tuple[float, ...] | None = None
        self.peak = 0
        self.tests = 0
        self._drop_later: list[int] = []

    def __len__(self) -> int:
        return len(self.live) + sum(p[1] for p in self.parked)

    def _add(self, b: Box) -> None:
        n = len(self.slots)
        if n == len(self.alive):
            size = max(64, 2 * n)
            grown, alive = np.zeros((size, len(b.hi))), np.zeros(size, bool)
            if n:
                grown[:n], alive[:n] = self.matrix[:n], self.alive[:n]
            self.matrix, self.alive = grown, alive
        self.matrix[n], self.alive[n] = b.hi, True
        self.slots.append(b)
        self.rows_at[b.number] = n
        self.live[b.number] = b
        if self.index == "sorted":
            bisect.insort(self.by_first, (b.hi[0], b.number))
        elif self.index == "blocks":
            if n // SLOTS >= len(self.tops):
                grown = np.full((max(8, 2 * len(self.tops)), len(b.hi)), -INF)
                grown[: len(self.tops)] = self.tops if len(self.tops) else grown[:0]
                self.tops = grown
            self.tops[n // SLOTS] = np.maximum(self.tops[n // SLOTS], b.hi)

    def _drop(self, number: int) -> Box | None:
        b = self.live.pop(number, None)
        if b is not None:
            row = self.rows_at.pop(number)
            self.alive[row] = False
            self.slots[row] = None
            if self.index == "sorted":
                del self.by_first[bisect.bisect_left(self.by_first, (b.hi[0], number))]
            if len(self.slots) > 2 * len(self.live) + 64:
                self._pack()
        return b

    def _pack(self) -> None:
        """Rebuild the corner matrix without dead rows."""
        boxes = list(self.live.values())
        self.live, self.rows_at, self.slots, self.alive = {}, {}, [], np.zeros(0, bool)
        self.by_first, self.tops = [], np.zeros((0, 0))
        for b in boxes:
            self._add(b)

    def push(self, boxes: Sequence[Box]) -> None:
        for b in boxes:
            self._add(b)
        self._lead(boxes)
        self.peak = max(self.peak, len(self))
        if self.spill_after and self.spark and len(self.live) > self.spill_after:
            self._park()

    def _lead(self, boxes: Sequence[Box]) -> None:
        """Boxes that come in and hold the clicked point go before those that held it so far, whose parts they are."""
        if self.clicked is not None and boxes:
            hi, r = self.corners(boxes), np.asarray(self.clicked)
            near = np.flatnonzero(((r < hi) | ((hi == INF) & (r == INF))).all(axis=1))
            self.first = [boxes[i].number for i in near if contains(boxes[i], self.clicked)] + self.first

    def take(self, k: int) -> list[Box]:
        if not self.live and self.parked:
            self._unpark()
        numbers = [n for n in self.first if n in self.live][:k]
        self.first = [n for n in self.first if n in self.live and n not in numbers]
        if len(numbers) < k:
            rest = (n for n in self.live if n not in numbers)
            rest = list(itertools.islice(rest, k - len(numbers)) if self.order == "fifo" else rest)
            if self.order == "lifo":
                rest = rest[::-1]
            elif self.order == "best":
                rest.sort(key=lambda n: sum(h for h in self.live[n].hi if h != INF) if any(h != INF for h in self.live[n].hi) else INF)
            elif self.order == "random":
                rest = [rest[i] for i in self.rng.permutation(len(rest))]
            numbers += rest[: k - len(numbers)]
        return [self._drop(n) for n in numbers]

    def corners(self, boxes: Sequence[Box]) -> np.ndarray:
        return np.array([b.hi for b in boxes]) if boxes else np.zeros((0, 0))

    def containing(self, row: Sequence[float], upto: int | None = None) -> list[Box]:
        """Live boxes that contain the row; with `upto` only among the first so many of the list."""
        r = np.asarray(row)
        if upto is None:
            waiting, self.parked = self.parked, []
            for p in waiting:
                if ((r < p[2]) | (p[2] == INF)).all():
                    self._fetch(p)
                else:
                    self.parked.append(p)
        rows = np.flatnonzero(self.alive[: len(self.slots)])[:upto]
        if not len(rows):
            return []
        if self.index == "sorted" and r[0] != INF:
            near = np.array(sorted(self.rows_at[n] for _, n in self.by_first[bisect.bisect_right(self.by_first, (float(r[0]), INF)) :]), np.int64)
            near = near[near <= rows[-1]]
        elif self.index == "blocks":
            tops = self.tops[: -(-len(self.slots) // SLOTS)]
            high = ((r < tops) | (tops == INF)).all(axis=1)
            near = rows[high[rows // SLOTS]]
        else:
            near = rows
        hi = self.matrix[near]
        self.tests += len(near)
        hit = near[((r < hi) | ((hi == INF) & (r == INF))).all(axis=1)] if len(near) else near
        found = [self.slots[i] for i in hit]
        return [b for b in found if b.lo is None or contains(b, row)]

    def remove(self, boxes: Sequence[Box]) -> None:
        for b in boxes:
            self._drop(b.number)

    def drop_covered(self, fresh: Sequence[Box], done: Sequence[Box] = ()) -> list[Box]:
        """Of the fresh boxes those not inside a live (or given done) box; live boxes inside a fresh one are dropped."""
        plain = [b for b in fresh if b.lo is None]
        if not plain:
            return list(fresh)
        # among the fresh boxes first: of equal ones the earliest stays
        new = self.corners(plain)
        at_least = np.ones((len(plain), len(plain)), bool)
        for i in range(new.shape[1]):
            at_least &= new[None, :, i] >= new[:, None, i]
        equal = at_least & at_least.T
        inside = (at_least & ~equal).any(axis=1) | (equal & np.tri(len(plain), k=-1, dtype=bool)).any(axis=1)
        keep = ~inside
        past = self.corners(list(done))
        for k in np.flatnonzero(keep) if len(past) else ():
            keep[k] = not any(done[i].number not in plain[k].ancestors for i in np.flatnonzero((past >= new[k]).all(axis=1)))
        rows = np.flatnonzero(self.alive[: len(self.slots)])
        for a in range(0, len(rows), 4096):
            part = rows[a : a + 4096]
            hi = self.matrix[part]
            some = np.flatnonzero(keep)
            above, below = np.ones((len(some), len(part)), bool), np.ones((len(some), len(part)), bool)
            for i in range(new.shape[1]):
                x, y = new[some, None, i], hi[None, :, i]
                above &= y >= x
                below &= y <= x
            keep[some[above.any(axis=1)]] = False
            for number in [self.slots[r].number for r in part[(below & ~above.any(axis=1)[:, None]).any(axis=0)]]:
                self._drop_later.append(number)
        for number in self._drop_later:
            self._drop(number)
        self._drop_later = []
        chosen = {b.number for b, k in zip(plain, keep) if k}
        return [b for b in fresh if b.lo is not None or b.number in chosen]

    def click(self, point: Sequence[float]) -> int:
        """Boxes with the clicked point come next, and those of their parts that hold it; if none holds it, the box nearest to it."""
        self.clicked = tuple(float(p) for p in point)
        near = [b.number for b in self.containing(point)]
        if not near and self.live:
            near = [min(self.live.values(), key=lambda b: sum(max(0.0, p - h) for p, h in zip(point, b.hi))).number]
        self.first = near + [n for n in self.first if n not in near]
        return len(near)

    def rows(self) -> list[tuple]:
        while self.parked:
            self._unpark()
        return [self.row_of(b) for b in self.live.values()]

    @staticmethod
    def row_of(b: Box) -> tuple:
        return (b.number, list(b.hi), list(b.lo) if b.lo else None, sorted(b.ancestors), list(b.born_of) if b.born_of else None, b.dim)

    SCHEMA = "number long, hi array<double>, lo array<double>, ancestors array<long>, born_of array<double>, dim int"

    @staticmethod
    def box_of(r) -> Box:
        return Box(tuple(r.hi), tuple(r.lo) if r.lo else None, frozenset(r.ancestors), tuple(r.born_of) if r.born_of else None, r.dim, r.number)

    def _park(self) -> None:
        from frontier.operators.points import shared_path

        # the part that waits is cut along the first bound, so that the highest corners tell the tables apart
        away = sorted(list(self.live.values())[self.spill_after // 2 :], key=lambda b: b.hi)
        self.remove(away)
        size = max(1, -(-len(away) // 4))
        for at in range(0, len(away), size):
            part = away[at : at + size]
            path = shared_path(self.spark, "worklist")
            self.spark.createDataFrame([self.row_of(b) for b in part], self.SCHEMA).coalesce(1).write.parquet(path)
            self.parked.append((path, len(part), np.max([b.hi for b in part], axis=0)))

    def _unpark(self) -> None:
        self._fetch(self.parked.pop(0))

    def _fetch(self, parked) -> None:
        for r in self.spark.read.parquet(parked[0]).orderBy("number").toLocalIterator():
            b = self.box_of(r)
            self._add(b)
            self._lead([b])
