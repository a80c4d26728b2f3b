"""A clustered layout as the one index for all dimensions, and searches over it.

Rows are cut into cells by quantiles of each dimension, ordered along a Z curve and written
in that order, so a cell is a few neighbouring row groups. A small summary holds the corners and
the row count of every cell. A search looks only at cells whose lower corner lies in its box,
nearest corner first, and stops when no unread cell can hold anything nearer.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from frontier.functions.kernels import dominated_mask
from frontier.functions.prefs import KEY, Distance, PreferenceSpec, order_key, prefer, with_keys
from frontier.operators.batch import frontier_two_phase
from frontier.operators.boxes import INF, Box, in_box


def _cell(spec: PreferenceSpec, cuts: list[list[float]], bits: int) -> Column:
    """Interleaved bits of the quantile bins of all keys."""
    out = F.lit(0).cast("long")
    for i, (k, c) in enumerate(zip(spec.keys, cuts)):
        b = F.lit(0).cast("long")
        for cut in sorted(set(c)):
            b = b + (F.col(k) > F.lit(cut)).cast("long")
        for bit in range(bits):
            out = out + F.shiftleft(F.shiftright(b, bit).bitwiseAND(F.lit(1)), bit * spec.d + i)
    return out


def build_layout(df: DataFrame, spec: PreferenceSpec, path: str, bits: int = 3, partitions: int | None = None) -> Layout:
    """Write `df` clustered on its keys to `path`/rows, its cell summary to `path`/cells."""
    keyed = with_keys(df, spec)
    shares = [j / (1 << bits) for j in range(1, 1 << bits)]
    row = keyed.agg(*(F.percentile_approx(k, shares, 1000).alias(k) for k in spec.keys)).first()
    cuts = [list(row[k] or []) for k in spec.keys]
    _write(keyed.withColumn("_cell", _cell(spec, cuts, bits)), path, partitions, "overwrite")
    spark = df.sparkSession
    spark.createDataFrame([(i, [float(x) for x in c]) for i, c in enumerate(cuts)], "dim int, cuts array<double>").coalesce(1).write.mode("overwrite").parquet(f"{path}/cuts")
    return Layout(spark, path, spec)


def _write(keyed: DataFrame, path: str, partitions: int | None, mode: str) -> None:
    dealt = keyed.repartitionByRange(partitions, "_cell") if partitions else keyed.repartitionByRange("_cell")
    dealt.sortWithinPartitions("_cell").write.mode(mode).parquet(f"{path}/rows")
    # the summary of these rows only: cell_summary() joins what several writes say of a cell
    source = keyed.sparkSession.read.parquet(f"{path}/rows") if mode == "overwrite" else keyed
    keys = [c for c in keyed.columns if c.startswith(KEY)]
    cells = source.groupBy("_cell").agg(F.count(F.lit(1)).alias("rows"), F.array(*(F.min(k) for k in keys)).alias("lo"), F.array(*(F.max(k) for k in keys)).alias("hi"))
    cells.coalesce(1).write.mode(mode).parquet(f"{path}/cells")


class Layout:
    """A stored layout; serves its dimensions and every subset of them."""

    def __init__(self, spark: SparkSession, path: str, spec: PreferenceSpec, dims: Sequence[int] | None = None):
        self.spark, self.path, self.spec = spark, path, spec
        self.dims = list(dims) if dims is not None else list(range(spec.d))

    def rows(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/rows")

    def table(self) -> DataFrame:
        """The stored rows without the layout's own columns."""
        rows = self.rows()
        return rows.select(*(c for c in rows.columns if c != "_cell" and not c.startswith(KEY)))

    def keys(self) -> DataFrame:
        """Key columns of the chosen dimensions under the names a spec over them uses."""
        return self.rows().select("_cell", *(F.col(f"{KEY}{i}").alias(f"{KEY}{n}") for n, i in enumerate(self.dims)))

    def cell_summary(self) -> DataFrame:
        """cell, rows, lo, hi over the chosen dimensions."""
        pick = lambda c, best: F.array(*(best(F.element_at(c, i + 1)) for i in self.dims))
        return self.spark.read.parquet(f"{self.path}/cells").groupBy("_cell").agg(F.sum("rows").alias("rows"), pick("lo", F.min).alias("lo"), pick("hi", F.max).alias("hi"))

    def project(self, dims: Sequence[int]) -> Layout:
        """The same files seen over a subset of the dimensions: no other index is needed."""
        return Layout(self.spark, self.path, self.spec.subset(dims), [self.dims[i] for i in dims])

    def append(self, df: DataFrame) -> None:
        """Add rows: sorted into cells by the stored cuts; their summary is added to the stored one."""
        cuts = [r.cuts for r in self.spark.read.parquet(f"{self.path}/cuts").orderBy("dim").collect()]
        bits = (max(map(len, cuts), default=0) + 1).bit_length() - 1
        _write(with_keys(df, self.spec).withColumn("_cell", _cell(self.spec, cuts, bits)), self.path, None, "append")

    def compact(self, path: str, bits: int = 3) -> Layout:
        """The same rows under new cuts at another path, after many appends."""
        return build_layout(self.table(), self.spec, path, bits)

    def live_cells(self, strong: int = 256, near: Sequence[float] | None = None) -> DataFrame:
        """Cells that may hold frontier rows: those whose lower corner no other cell's upper corner dominates.

        With `near` the first two dimensions give way to the distance from that position, of which a cell knows a
        least and a largest value. Upper corners of at most `strong` cells (those nearest the best
        corner) are sent along; that drops fewer cells than all of them would, never a wrong one.
        """
        cells = self.cell_summary()
        if near is not None:
            rest = lambda c: F.slice(c, F.lit(3), F.greatest(F.size(c) - 2, F.lit(0)))
            cells = cells.withColumns({"_lo": F.concat(F.array(distance_bound(near, "lo", "hi")), rest("lo")), "_hi": F.concat(F.array(distance_bound(near, "lo", "hi", largest=True)), rest("hi"))})
            cells = cells.select("_cell", "rows", F.col("_lo").alias("lo"), F.col("_hi").alias("hi"))
        d = len(self.dims) - (near is not None)
        total = F.aggregate("hi", F.lit(0.0), lambda a, x: a + x)
        rivals = np.array([r.hi for r in cells.orderBy(total).limit(strong).select("hi").collect()]).reshape(-1, d)
        rivals = rivals[~dominated_mask(rivals, rivals)]
        beaten = F.lit(False)
        for r in rivals.tolist():
            le = F.forall(F.zip_with("lo", F.array(*map(F.lit, r)), lambda a, b: a >= b), lambda x: x)
            lt = F.exists(F.zip_with("lo", F.array(*map(F.lit, r)), lambda a, b: a > b), lambda x: x)
            beaten = beaten | (le & lt)
        return cells.where(~beaten)

    def near_user(self, position: Sequence[float]) -> DataFrame:
        """Frontier of (distance from `position` over the first two dimensions, the other dimensions), reading live cells only.

        The distance is not stored: bounds of it per cell come from the cell's corners, so one layout
        serves a user wherever they go. The first two dimensions must be minimised (their keys are positions).
        """
        if any(p.goal != "min" for p in self.spec.dims[:2]):
            raise ValueError("the first two dimensions are positions: minimise them")
        live = self.live_cells(near=position).select("_cell")
        rows = self.rows().join(live, "_cell", "left_semi")
        x, y, *others = self.spec.dims
        far = F.sqrt((x.column() - F.lit(float(position[0]))) * (x.column() - F.lit(float(position[0]))) + (y.column() - F.lit(float(position[1]))) * (y.column() - F.lit(float(position[1]))))
        wide = rows.select(*(c for c in rows.columns if c != "_cell" and not c.startswith(KEY)), far.alias("_distance"))
        return frontier_two_phase(wide, prefer(order=[("_distance", "min"), *((p.expr, p.goal) for p in others)])).drop("_distance")

    def best_first_cells(self, box: Box, f: Distance, lo, hi, k: int, below: float | None = None, skip: Sequence[int] = ()) -> list:
        """The k cells that reach into the box, nearest lower corner first (and nearer than `below`)."""
        corner = self.cell_summary().withColumns({f"{KEY}{i}": F.element_at("lo", i + 1) for i in range(len(self.dims))})
        corner = corner.where(in_box(Box(box.hi), self.spec)).withColumn("far", f.column(self.spec, lo, hi))
        if below is not None:
            corner = corner.where(F.col("far") <= F.lit(below))
        if skip:
            corner = corner.where(~F.col("_cell").isin(list(skip)))
        return corner.orderBy("far", "_cell").limit(k).select("_cell", "far", "rows").collect()

    def bounds(self):
        row = self.cell_summary().agg(*(F.min(F.element_at("lo", i + 1)).alias(f"a{i}") for i in range(len(self.dims))), *(F.max(F.element_at("hi", i + 1)).alias(f"b{i}") for i in range(len(self.dims)))).first()
        n = len(self.dims)
        return [row[f"a{i}"] or 0.0 for i in range(n)], [row[f"b{i}"] or 0.0 for i in range(n)]

    def searcher(self) -> LayoutSearcher:
        return LayoutSearcher(self)


class LayoutSearcher:
    """Bounded nearest-point searches that read few cells: branch and bound over the cell summary.

    A summary of at most `summary_cells` cells (counted) is held on the driver, where all boxes of a step pick
    their cells at once; one job then reads the cells of all of them. A larger summary stays a
    table that is asked box by box. With `cache` live cells' rows stay cached on the executors between searches.
    """

    def __init__(self, layout: Layout, first: int = 16, cache: bool = False, summary_cells: int = 200_000):
        self.layout, self.spec, self.first = layout, layout.spec, first
        self.lo, self.hi = layout.bounds()
        self.searches = self.rows_read = self.jobs = self.cells_read = 0
        self.keys = layout.keys()
        if cache:
            self.keys = self.keys.join(layout.live_cells().select("_cell"), "_cell", "left_semi").persist()
        summary, self.cells = layout.cell_summary(), None
        if summary.count() <= summary_cells:
            held = summary.orderBy("_cell").toArrow()
            self.cells, self.sizes = held["_cell"].to_numpy(), held["rows"].to_numpy()
            self.low = np.array(held["lo"].to_pylist(), float).reshape(-1, self.spec.d)

    def prefer(self, f: Distance) -> None:
        self.f = f
        if self.cells is not None:
            self.far = f.rows(self.low, self.lo, self.hi) if len(self.low) else np.zeros(0)
            self.order = np.argsort(self.far, kind="stable")

    def search(self, boxes: Sequence[Box]) -> list[tuple[float, ...] | None]:
        if self.cells is None:
            return [self._one(b) for b in boxes]
        self.searches += len(boxes)
        key = order_key(self.f, self.spec, self.lo, self.hi)
        best: list = [None] * len(boxes)
        corners = [np.array(b.hi) for b in boxes]
        # cells that reach into each box, nearest lower corner first
        wait = [self.order[((self.low[self.order] < c) | (np.isinf(c) & np.isinf(self.low[self.order]))).all(axis=1)] for c in corners]
        take = self.first
        while True:
            wait = [w if b is None else w[self.far[w] <= b[0]] for w, b in zip(wait, best)]
            open_boxes = [i for i, w in enumerate(wait) if len(w)]
            if not open_boxes:
                return [tuple(float(x) for x in b[1:]) if b else None for b in best]
            now = np.unique(np.concatenate([wait[i][:take] for i in open_boxes]))
            self.rows_read += int(self.sizes[now].sum())
            self.cells_read += len(now)
            self.jobs += 1
            rows = self.keys.where(F.col("_cell").isin(self.cells[now].tolist()))
            got = rows.agg(*(F.min(F.when(in_box(boxes[i], self.spec), key)).alias(f"b{i}") for i in open_boxes)).first()
            for i in open_boxes:
                new = got[f"b{i}"]
                if new is not None and (best[i] is None or tuple(new) < tuple(best[i])):
                    best[i] = new
                wait[i] = wait[i][take:]
            take *= 4

    def _one(self, box: Box):
        self.searches += 1
        best, read, take = None, [], self.first
        key = order_key(self.f, self.spec, self.lo, self.hi)
        while True:
            cells = self.layout.best_first_cells(box, self.f, self.lo, self.hi, take, best[0] if best else None, read)
            self.jobs += 1
            if not cells:
                return tuple(float(x) for x in best[1:]) if best else None
            numbers = [c["_cell"] for c in cells]
            self.rows_read += sum(c["rows"] for c in cells)
            self.cells_read += len(numbers)
            got = self.keys.where(F.col("_cell").isin(numbers)).where(in_box(box, self.spec)).agg(F.min(key).alias("best")).first().best
            self.jobs += 1
            if got is not None and (best is None or tuple(got) < tuple(best)):
                best = got
            read += numbers
            take *= 4

    def close(self) -> None:
        self.keys.unpersist()


def distance_bound(position: Sequence[float], lo: str, hi: str, largest: bool = False) -> Column:
    """Least (or largest) distance from a position to the points of a cell with corners `lo`, `hi`: the bound of a dimension that is not stored."""
    total = F.lit(0.0)
    for i, p in enumerate(position):
        a, b = F.element_at(lo, i + 1) - F.lit(float(p)), F.lit(float(p)) - F.element_at(hi, i + 1)
        gap = F.greatest(-a, -b) if largest else F.greatest(a, F.lit(0.0), b)
        total = total + gap * gap
    return F.sqrt(total)


__all__ = ["INF", "Layout", "LayoutSearcher", "build_layout", "distance_bound"]
