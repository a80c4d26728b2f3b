"""Nearest-first online evaluation: results at once, more with time, never one taken back.

A worklist starts with the whole space. A search takes a box and finds its nearest point,
which is a frontier point; the box is replaced by smaller ones that leave out what the point
dominates; an empty box is dropped. In more than two dimensions boxes overlap and a point may
be met again: `dups` says what to do about it.

  after        a repeated hit is not emitted, its box is split all the same
  split_all    a hit splits every live box that contains it, so it is met once
  after_merge  as after; on a repeat, boxes born of the same point are merged, unless that takes in a point found before
  disjoint     boxes are cut into orthants that do not overlap; hits are candidates until a
               last filter, which makes this variant not progressive
  mixed        split_all on part of the worklist, after on the rest: mix=("size", n) while it is
               at most n long, ("share", s) its first part, ("count", k) its first k boxes
"""

from __future__ import annotations

import json
import time
from collections.abc import Iterator, Sequence

import numpy as np
from pyspark.sql import DataFrame

from frontier.functions.kernels import dominated_mask, local_frontier
from frontier.functions.prefs import Distance, PreferenceSpec, Sum, distance_from, distance_name, fetch, weights_from_click
from frontier.operators.batch import keys_frame
from frontier.operators.boxes import Box, Worklist, merge_boxes, related, split, split_orthants, whole
from frontier.operators.nearest import make_searcher


class Seen:
    """Points found so far with their number of finds; beyond `limit` the older half goes to a table in the shared folder."""

    def __init__(self, spark=None, limit: int | None = None):
        self.spark, self.limit = spark, limit
        self.now: dict[tuple[float, ...], int] = {}
        self.path: str | None = None
        self.stored = self.stored_repeats = self.most = 0

    def meet(self, hits: Sequence[tuple[float, ...]]) -> list[bool]:
        """Count the hits; for each, whether it is met for the first time."""
        away = self._stored([h for h in dict.fromkeys(hits) if h not in self.now])
        fresh = []
        for h in hits:
            fresh.append(h not in self.now and h not in away)
            if h in away:
                self.stored_repeats += 1
            else:
                self.now[h] = self.now.get(h, 0) + 1
                self.most = max(self.most, self.now[h])
        if self.limit and len(self.now) > self.limit:
            self._store()
        return fresh

    def _stored(self, hits) -> set[tuple[float, ...]]:
        if self.path is None or not hits:
            return set()
        asked = self.spark.createDataFrame([(list(h),) for h in hits], "point array<double>")
        return {tuple(r.point) for r in self.spark.read.parquet(self.path).select("point").join(asked, "point", "left_semi").collect()}  # at most the hits asked for

    def _store(self) -> None:
        from frontier.operators.points import shared_path

        self.path = self.path or shared_path(self.spark, "seen")
        old = list(self.now.items())[: len(self.now) // 2]
        self.spark.createDataFrame([(list(h), n) for h, n in old], "point array<double>, finds int").coalesce(1).write.mode("append").parquet(self.path)
        self.stored += len(old)
        self.stored_repeats += sum(n - 1 for _, n in old)
        for h, _ in old:
            del self.now[h]

    def __len__(self) -> int:
        return len(self.now) + self.stored

    @property
    def repeats(self) -> int:
        return sum(self.now.values()) - len(self.now) + self.stored_repeats


class OnlineFrontier:
    def __init__(
        self, df: DataFrame, spec: PreferenceSpec, f: Distance | None = None, dups: str = "split_all", supersede: str = "live", merge: bool = False,
        mix: tuple[str, float] = ("share", 0.2), order: str = "fifo", batch: int = 16, copies: str = "keep", where: str | None = None,
        worklist_index: str = "none", spill_after: int | None = None, searcher=None, recorder=None, local_values: int = 16_000_000, seen_limit: int | None = None,
    ):
        if dups not in ("after", "split_all", "after_merge", "disjoint", "mixed"):
            raise ValueError(f"unknown dups {dups!r}")
        if supersede not in ("off", "live", "live+done"):
            raise ValueError(f"unknown supersede {supersede!r}")
        if spec.diff:
            raise ValueError("use frontier_by() for groups")
        self.df, self.where = df.where(where) if where else df, where
        self.spec, self.dups, self.supersede, self.merge, self.mix = spec, dups, supersede, merge or dups == "after_merge", mix
        self.batch, self.copies, self.recorder = batch, copies, recorder
        self.started = time.perf_counter()
        self.searcher = searcher or make_searcher(self.df, spec, local_values)
        self.lo, self.hi = self.searcher.lo, self.searcher.hi
        self.f = f or Sum()
        self.searcher.prefer(self.f)
        self.work = Worklist(order, spill_after, worklist_index, spark=df.sparkSession)
        self.work.push([whole(spec.d)])
        self.seen = Seen(df.sparkSession, seen_limit)
        self.emitted: list[tuple[float, ...]] = []
        self.times: list[float] = []
        self.reactions: list[float] = []
        self.asked: float | None = None
        self.done_boxes: list[Box] = []
        self.crossed = False
        self.known = np.zeros((0, spec.d))  # points found, for the check of merged boxes
        self.empty = 0

    # --- the loop --------------------------------------------------------------------------

    def _step(self, size: int) -> list[tuple[float, ...]]:
        """Search up to `size` boxes in one go; returns the points met for the first time."""
        taken = self.work.take(size)
        found = self.searcher.search(taken)
        fresh: list[tuple[float, ...]] = []
        open_boxes: list[tuple[Box, tuple[float, ...]]] = []
        for box, hit in zip(taken, found):
            if hit is None:
                self.empty += 1
            else:
                open_boxes.append((box, hit))
        fresh += [h for (_, h), new in zip(open_boxes, self.seen.meet([h for _, h in open_boxes])) if new]
        if self.merge and fresh:
            self.known = np.concatenate([self.known, np.array(fresh)])
        if self.supersede == "live+done":
            self.done_boxes += taken
        children: list[Box] = []
        if self.dups == "disjoint":
            for box, hit in open_boxes:
                children += split_orthants(box, hit)
        elif self.dups in ("after", "after_merge"):
            for box, hit in open_boxes:
                children += split(box, hit)
        else:
            # every box of this round that contains several of its hits is split by all of them
            hits = list(dict.fromkeys(hit for _, hit in open_boxes))
            reach = self._reach()
            touched: dict[int, Box] = {b.number: b for b, _ in open_boxes}
            for hit in hits:
                for b in self.work.containing(hit, reach):
                    touched[b.number] = b
            self.work.remove(list(touched.values()))
            own = {b.number: h for b, h in open_boxes}
            for b in touched.values():
                parts = split(b, own[b.number]) if b.number in own else [b]
                for hit in hits:
                    if hit != own.get(b.number):
                        parts = [c for p in parts for c in (split(p, hit) if _holds(p, hit) else [p])]
                children += parts
        self._push(children)
        for hit in fresh:
            self.emitted.append(hit)
            self.times.append(time.perf_counter() - self.started)
            if self.recorder:
                self.recorder.hit(self, hit)
        if fresh and self.asked is not None:
            self.reactions.append(time.perf_counter() - self.asked)
            self.asked = None
        if self.recorder:
            self.recorder.step(self)
        return fresh

    def _reach(self) -> int | None:
        """How far down the worklist a hit splits boxes."""
        if self.dups == "split_all":
            return None
        kind, amount = self.mix
        if kind == "size":
            return None if len(self.work) <= amount else 0
        return int(len(self.work) * amount) if kind == "share" else int(amount)

    def _push(self, children: list[Box]) -> None:
        if self.merge:
            children = self._merged(children)
        if self.supersede != "off":
            before = len(children)
            done = self.done_boxes if self.supersede == "live+done" and not self.crossed else ()
            children = self.work.drop_covered(children, done)
            self.crossed |= len(children) < before
        self.work.push(children)

    def _merged(self, children: list[Box]) -> list[Box]:
        """Join boxes born of the same point in the same dimension.

        Not if one descends from the other, and not if the joined box takes in a point found before, which
        would then be met once more: so merging never adds searches, and the session ends.
        """
        live = {(b.born_of, b.dim): b for b in self.work.live.values() if b.born_of is not None and b.lo is None}
        out: dict[tuple, Box] = {}
        loose = []
        for c in children:
            key = (c.born_of, c.dim)
            mate = None if c.born_of is None or c.lo is not None else out.get(key) or live.get(key)
            joined = merge_boxes(mate, c) if mate is not None and not related(mate, c) else None
            if joined is not None and not _holds_any(joined, self.known):
                self.work.remove([mate])
                live.pop(key, None)
                out[key] = joined
            elif key in out:
                loose.append(c)
            else:
                out[key] = c
        return [*out.values(), *loose]

    # --- results ---------------------------------------------------------------------------

    def next(self, k: int) -> np.ndarray:
        """At least k further points (as key rows) unless there are fewer; the first search looks at one box only."""
        out: list[tuple[float, ...]] = []
        while len(self.work) and len(out) < k:
            out += self._step(1 if not len(self.seen) else self.batch)
        if self.dups == "disjoint":
            rows = np.array(self.emitted or np.zeros((0, self.spec.d)))
            out = [tuple(r) for r in rows[~dominated_mask(rows, rows)].tolist()] if not len(self.work) else out
        return np.array(out) if out else np.zeros((0, self.spec.d))

    def stream(self) -> Iterator[tuple[float, ...]]:
        """Points one by one, as they are found."""
        while len(self.work):
            yield from self._step(1 if not len(self.seen) else self.batch)

    def keys(self) -> np.ndarray:
        rows = np.array(self.emitted) if self.emitted else np.zeros((0, self.spec.d))
        return local_frontier(rows) if self.dups == "disjoint" else rows

    def rows(self) -> DataFrame:
        """The rows (all copies, with payload) of the points found so far."""
        out = fetch(self.df, self.spec, keys_frame(self.df, self.spec, self.keys()))
        return out.dropDuplicates([p.expr for p in self.spec.dims]) if self.copies == "collapse" else out

    def run(self) -> DataFrame:
        while len(self.work):
            self._step(1 if not len(self.seen) else self.batch)
        self.searcher.close()
        return self.rows()

    # --- steering ---------------------------------------------------------------------------

    def click(self, point: Sequence[float], weigh: bool = False) -> int:
        """Continue near a clicked point (in the units of the columns); returns how many boxes hold it."""
        signs = [-1.0 if p.goal == "max" else 1.0 for p in self.spec.dims]
        key = [s * float(v) for s, v in zip(signs, point)]
        self.asked = time.perf_counter()
        if weigh:
            spans = [b - a if b > a else 1.0 for a, b in zip(self.lo, self.hi)]
            self.prefer(weights_from_click(key, self.lo, spans))
        return self.work.click(key)

    def prefer(self, f: Distance) -> None:
        """Go on with another distance; points and boxes stay valid."""
        self.asked = time.perf_counter()
        self.f = f
        self.searcher.prefer(f)

    # --- measures, checkpoints ----------------------------------------------------------------

    def stats(self) -> dict[str, float]:
        size = len(self.seen)
        return {
            "size": size, "searches": self.searcher.searches, "empty_searches": self.empty, "searches_per_hit": self.searcher.searches / max(1, size),
            "repeat_hits": self.seen.repeats, "max_finds": self.seen.most, "peak_boxes": self.work.peak, "box_tests": self.work.tests,
            "rows_read": self.searcher.rows_read, "jobs": self.searcher.jobs, "run_seconds": self.times[-1] if self.times else 0.0,
        }

    def save(self, path: str) -> None:
        """Everything the session needs to go on, as tables under `path`: boxes (live and searched), points, options.

        A Custom distance has no name; resume() then needs it again.
        """
        spark = self.df.sparkSession
        put = lambda rows, schema, name: spark.createDataFrame(rows, schema).coalesce(1).write.mode("overwrite").parquet(f"{path}/{name}")
        put([(*r, i) for i, r in enumerate(self.work.rows())], Worklist.SCHEMA + ", place long", "boxes")
        put([(*Worklist.row_of(b), i) for i, b in enumerate(self.done_boxes)], Worklist.SCHEMA + ", place long", "done")
        put([(i, list(h), self.seen.now.get(h, 1)) for i, h in enumerate(self.emitted)], "i long, point array<double>, finds int", "hits")
        options = {
            "dups": self.dups, "supersede": self.supersede, "merge": self.merge, "mix": self.mix, "order": self.work.order, "batch": self.batch, "copies": self.copies, "where": self.where,
            "worklist_index": self.work.index, "spill_after": self.work.spill_after, "seen_limit": self.seen.limit,
        }
        state = {"options": options, "distance": distance_name(self.f), "crossed": self.crossed, "empty": self.empty, "first": self.work.first, "clicked": self.work.clicked, "rows": [len(self.emitted), *self.lo, *self.hi], "dims": [[str(p.expr), p.goal] for p in self.spec.dims]}
        put([(json.dumps(state),)], "state string", "state")


def _holds_any(box: Box, rows: np.ndarray) -> bool:
    corner = np.array(box.hi)
    return bool(((rows < corner) | (np.isinf(corner) & (rows == corner))).all(axis=1).any())


def _holds(box: Box, hit: tuple[float, ...]) -> bool:
    return all(v < h or h == float("inf") and v == float("inf") for v, h in zip(hit, box.hi))


def resume(path: str, df: DataFrame, spec: PreferenceSpec, f: Distance | None = None, **how) -> OnlineFrontier:
    """The session saved under `path`, going on over the same rows: with its distance, filter, policies and guards.

    `f` replaces the saved distance, `how` single options. Another preference, or rows with other bounds, are refused.
    """
    spark = df.sparkSession
    state = json.loads(spark.read.parquet(f"{path}/state").first().state)
    if state["dims"] != [[str(p.expr), p.goal] for p in spec.dims]:
        raise ValueError(f"the session was saved for {state['dims']}")
    f = f or distance_from(state["distance"])
    session = OnlineFrontier(df, spec, f, **{**state["options"], "mix": tuple(state["options"]["mix"]), **how})
    if [*session.lo, *session.hi] != state["rows"][1:]:
        raise ValueError("these are not the rows the session was saved over: their bounds differ")
    session.work.remove(list(session.work.live.values()))
    load = lambda name, order: spark.read.parquet(f"{path}/{name}").orderBy(order).toLocalIterator()
    # numbers of this process must not meet those of the saved one
    moved = lambda b: Box(b.hi, b.lo, frozenset(-1 - a for a in b.ancestors), b.born_of, b.dim, -1 - b.number)
    session.work.push([moved(Worklist.box_of(r)) for r in load("boxes", "place")])
    session.work.first = [-1 - n for n in state["first"]]
    session.work.clicked = tuple(state["clicked"]) if state.get("clicked") else None
    session.done_boxes = [moved(Worklist.box_of(r)) for r in load("done", "place")]
    session.crossed, session.empty = state["crossed"], state["empty"]
    for r in load("hits", "i"):
        session.emitted.append(tuple(r.point))
        session.seen.now[tuple(r.point)] = r.finds
        session.times.append(0.0)
    session.known = np.array(session.emitted).reshape(-1, spec.d)
    return session
