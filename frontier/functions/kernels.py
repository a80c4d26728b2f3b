"""NumPy kernels on key matrices (rows x dimensions, smaller is better).

They run inside mapInArrow / applyInArrow on executors; blocks bound the size of every
intermediate mask.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import cloudpickle

BLOCK = 2048
WIDE = 256  # from so many rows on each side bits are compared instead of values
FRONT = 64  # rows at the head of a self-organising window that every block meets first


def ship(name: str) -> None:
    """Pickle the functions of module `name` by value: executors need no copy of the package."""
    cloudpickle.register_pickle_by_value(sys.modules[name])


ship(__name__)


def to_matrix(df, d: int) -> np.ndarray:
    """The first d columns of a small DataFrame as a matrix on the driver."""
    table = df.toArrow()
    return np.column_stack([table.column(i).to_numpy() for i in range(d)]).astype(float) if table.num_rows else np.zeros((0, d))


def batch_matrix(batch: pa.RecordBatch, d: int) -> np.ndarray:
    return np.column_stack([batch.column(i).to_numpy(zero_copy_only=False) for i in range(d)]).astype(float) if batch.num_rows else np.zeros((0, d))


def matrix_batch(keys: np.ndarray, names: list[str]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(keys[:, i])) for i in range(len(names))], names=names)


def beaten_by_bits(rows: np.ndarray, by: np.ndarray) -> np.ndarray:
    """Which `rows` are dominated by some row of `by`, 64 of these at a time.

    Per dimension, entry v of a table marks the v smallest rows of `by`; the entries of a row's ranks, joined by
    "and", leave the rows of `by` that are at most as large everywhere. These are distinct, so that of two one
    dominates; a single one does if it is not the row itself.
    """
    by = np.unique(by[~np.isnan(by).any(axis=1)], axis=0)
    n, words = len(by), -(-len(by) // 64)
    out = np.zeros(len(rows), bool)
    if not n:
        return out
    columns, tables = np.sort(by, axis=0), []
    for i in range(by.shape[1]):
        order = np.argsort(by[:, i], kind="stable")
        table = np.zeros((n + 1, words), np.uint64)
        table[np.arange(1, n + 1), order // 64] = np.uint64(1) << (order % 64).astype(np.uint64)
        tables.append(np.bitwise_or.accumulate(table, axis=0))
    for a in range(0, len(rows), 4 * BLOCK):
        r = rows[a : a + 4 * BLOCK]
        held = None
        for i, table in enumerate(tables):
            some = table[np.searchsorted(columns[:, i], r[:, i], "right")]
            held = some if held is None else np.bitwise_and(held, some, out=held)
        number = np.bitwise_count(held).sum(axis=1, dtype=np.int64)
        lost = number > 1
        one = np.flatnonzero(number == 1)
        word = (held[one] != 0).argmax(axis=1)
        at = word * 64 + np.bitwise_count(held[one, word] - np.uint64(1)).astype(np.int64)
        lost[one] = (by[at] < r[one]).any(axis=1)
        out[a : a + 4 * BLOCK] = lost & ~np.isnan(r).any(axis=1)
    return out


def dominated_mask(rows: np.ndarray, by: np.ndarray) -> np.ndarray:
    """Which `rows` are dominated by some row of `by`; in blocks, strongest dominators first."""
    out = np.zeros(len(rows), bool)
    if not len(rows) or not len(by):
        return out
    by = by[np.argsort(by.sum(axis=1), kind="stable")]
    size = 64
    at = 0
    live = np.arange(len(rows))
    while at < len(by) and len(live):
        part = by[at : at + size]
        step = max(1, BLOCK * BLOCK // max(1, len(part)))
        gone = np.zeros(len(live), bool)
        for a in range(0, len(live), step):
            r = rows[live[a : a + step]]
            if len(part) >= WIDE and len(r) >= WIDE:
                gone[a : a + step] = beaten_by_bits(r, part)
                continue
            le = np.ones((len(r), len(part)), bool)
            lt = np.zeros((len(r), len(part)), bool)
            for i in range(rows.shape[1]):
                x, y = part[None, :, i], r[:, None, i]
                le &= x <= y
                lt |= x < y
            gone[a : a + step] = (le & lt).any(axis=1)
        out[live[gone]] = True
        live = live[~gone]
        at += size
        size = min(BLOCK, size * 2)
    return out


def sort_rows(keys: np.ndarray) -> np.ndarray:
    """Rows in the order (sum, k0, k1, ...): no row comes before one that dominates it."""
    # infinities (worst values) make sums meet; the keys that follow still order them
    total = keys.sum(axis=1)
    return keys[np.lexsort([*keys.T[::-1], total])]


def distinct_rows(keys: np.ndarray) -> np.ndarray:
    return np.unique(keys, axis=0) if len(keys) else keys


def local_frontier(keys: np.ndarray) -> np.ndarray:
    """Distinct frontier rows: sorted scan against an insert-only window, block by block."""
    keys = sort_rows(distinct_rows(keys))
    window = np.zeros((0, keys.shape[1]))
    at, size = 0, 256
    while at < len(keys):
        part = keys[at : at + size]
        part = part[~dominated_mask(part, window)]
        part = part[~dominated_mask(part, part)]
        window = np.concatenate([window, part])
        at += size
        size = min(BLOCK * 8, size * 2)
    return window


def grouped_frontier(rows: np.ndarray, of: np.ndarray, rounds: int = 16) -> np.ndarray:
    """Places of the distinct frontier rows of every group (`of`, an integer a row), all groups at a time.

    In the order (sum, keys) the first row of a group is a frontier row; it goes with all that it beats. What is
    left of a group after some rounds is solved by itself.
    """
    live = np.lexsort([*rows.T[::-1], rows.sum(axis=1), of])
    kept = [np.zeros(0, np.int64)]
    for _ in range(rounds):
        if not len(live):
            break
        starts = np.concatenate([[True], of[live[1:]] != of[live[:-1]]])
        heads = live[starts]
        kept.append(heads)
        live = live[~(rows[heads[np.cumsum(starts) - 1]] <= rows[live]).all(axis=1)]
    if len(live):
        edges = np.flatnonzero(np.concatenate([[True], of[live[1:]] != of[live[:-1]], [True]]))
        for a, b in zip(edges[:-1].tolist(), edges[1:].tolist()):
            part = live[a:b]
            _, first = np.unique(rows[part], axis=0, return_index=True)
            part = part[first]
            kept.append(part[~dominated_mask(rows[part], rows[part])])
    return np.concatenate(kept)


def _winners(rows: np.ndarray, window: np.ndarray) -> np.ndarray:
    """Place of the window row that beats most of a few of the rows (one or none)."""
    some = rows[:64]
    beats = ((window[None] <= some[:, None]).all(axis=2) & (window[None] < some[:, None]).any(axis=2)).sum(axis=0)
    return np.array([int(beats.argmax())]) if len(beats) and beats.max() else np.zeros(0, np.int64)


def window_scan(batches: Iterator[np.ndarray], d: int, window_rows: int, self_organise: bool = True, counter: dict | None = None) -> np.ndarray:
    """Rows streamed against a bounded window; what does not fit waits for another pass.

    With `self_organise` rows that dominated something move to the front of the window. A row is
    final once it has met every row that entered before it: after a pass, window rows that entered
    before (or in the block of) the first overflow are final, the rest goes on with the overflow.
    """
    if window_rows < 1:
        raise ValueError("the window holds at least one row")
    counter = counter if counter is not None else {}
    final = []
    source: Iterator[np.ndarray] = iter(batches)
    carried = np.zeros((0, d))
    while True:
        window, entered = carried, np.zeros(len(carried), np.int64)
        overflow: list[np.ndarray] = []
        first_overflow = None
        clock = 0
        for block in source:
            for a in range(0, len(block), BLOCK):
                rows = distinct_rows(block[a : a + BLOCK])
                counter["tests"] = counter.get("tests", 0) + len(rows) * len(window)
                if self_organise and len(window):
                    # the front of the window is met first; who wins there moves ahead of who does not
                    beats = (window[None, :FRONT] <= rows[:, None]).all(axis=2) & (window[None, :FRONT] < rows[:, None]).any(axis=2)
                    wins = np.zeros(len(window), np.int64)
                    wins[: beats.shape[1]] = beats.sum(axis=0)
                    rows = rows[~beats.any(axis=1)]
                rows, rest = rows[~dominated_mask(rows, window[FRONT:] if self_organise else window)], rows
                if self_organise and len(window):
                    lead = window[FRONT:][_winners(rest, window[FRONT:])] if len(rest) > len(rows) else None
                    order = np.argsort(-wins, kind="stable")
                    window, entered = window[order], entered[order]
                    if lead is not None and len(lead):
                        at = np.flatnonzero((window == lead[0]).all(axis=1))
                        order = np.concatenate([at, np.delete(np.arange(len(window)), at)])
                        window, entered = window[order], entered[order]
                rows = rows[~dominated_mask(rows, rows)]
                if len(rows) and len(window):
                    same = (rows[:, None, :] == window[None, :, :]).all(axis=2).any(axis=1)
                    rows = rows[~same]
                if not len(rows):
                    continue
                lost = dominated_mask(window, rows)
                window, entered = window[~lost], entered[~lost]
                clock += 1
                room = max(0, window_rows - len(window))
                window = np.concatenate([window, rows[:room]])
                entered = np.concatenate([entered, np.full(min(room, len(rows)), clock)])
                if len(rows) > room:
                    first_overflow = first_overflow or clock
                    overflow.append(rows[room:])
        counter["passes"] = counter.get("passes", 0) + 1
        if not overflow:
            return np.concatenate([*final, window]) if final else window
        done = entered <= first_overflow
        final.append(window[done])
        carried = window[~done]
        rest = np.concatenate(overflow)
        source = iter([rest[~dominated_mask(rest, window)]])


def halving(keys: np.ndarray, ways: int = 8, early: bool = True, leaf: int = 512) -> np.ndarray:
    """Divide and conquer: split at quantiles of one dimension, solve the parts, merge low parts into high ones."""
    keys = distinct_rows(keys)
    if early and len(keys) > leaf:
        strong = keys[np.argsort(keys.sum(axis=1), kind="stable")[:64]]
        keys = keys[~dominated_mask(keys, strong)]

    def solve(rows: np.ndarray, dim: int, tried: int) -> np.ndarray:
        if len(rows) <= leaf or tried >= rows.shape[1]:
            return local_frontier(rows)
        cuts = np.unique(np.quantile(rows[:, dim], np.linspace(0, 1, ways + 1)[1:-1]))
        side = np.searchsorted(cuts, rows[:, dim], "right")
        if (side == side[0]).all():
            return solve(rows, (dim + 1) % rows.shape[1], tried + 1)
        kept = np.zeros((0, rows.shape[1]))
        for s in np.unique(side):
            part = solve(rows[side == s], (dim + 1) % rows.shape[1], 0)
            part = part[~dominated_mask(part, kept)]  # a part can only be beaten by lower ones
            kept = np.concatenate([kept, part])
        return kept

    return solve(keys, 0, 0)


def bitslices(codes: np.ndarray) -> list[np.ndarray]:
    """Per dimension, packed bits over the rows: slice v marks the rows whose code is at most v."""
    out = []
    for i in range(codes.shape[1]):
        top = int(codes[:, i].max(initial=-1))
        out.append(np.stack([np.packbits(codes[:, i] <= v) for v in range(top + 1)]) if top >= 0 else np.zeros((0, 0), np.uint8))
    return out


def bitslice_dominated(points: np.ndarray, slices: list[np.ndarray], rule: str = "exact") -> np.ndarray:
    """Which code rows are dominated by a row behind the slices.

    exact / as_stated: some row is at most everywhere and less somewhere. certain: some row is less
    everywhere, which is certain dominance when codes are bins of values.
    """
    out = np.zeros(len(points), bool)
    if not len(points) or not all(s.size for s in slices):
        return out
    step = max(1, (BLOCK * BLOCK) // slices[0].shape[1])
    for a in range(0, len(points), step):
        at_most, less = None, None
        for s, v in zip(slices, points[a : a + step].T):
            # codes above all that the slices hold find the last one
            here = s[np.minimum(v, len(s) - 1)]
            below = s[np.minimum(np.maximum(v - 1, 0), len(s) - 1)]
            below[v == 0] = 0
            at_most = here if at_most is None else at_most & here
            less = below if less is None else (less & below if rule == "certain" else less | below)
        out[a : a + step] = (less if rule == "certain" else at_most & less).any(axis=1)
    return out
