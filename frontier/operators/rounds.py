"""Round-parallel nearest-first for the cluster: all live boxes are searched in one job a round.

Boxes and hits are tables in the shared folder; only counts come back to the driver. Regions do
not depend on each other, so the number of rounds is the depth of the tree of boxes, not the
number of results.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.functions.kernels import ship
from frontier.functions.prefs import Distance, PreferenceSpec, Sum, bounds, fetch, key_rows, order_key
from frontier.operators.batch import _locally, _solver, merge_partials, running_frontier
from frontier.operators.boxes import INF, inside, split_df
from frontier.operators.points import materialize

ship(__name__)

BOX_SCHEMA = "box_id long, hi array<double>"


def _split_by_all(corner: np.ndarray, hits: np.ndarray) -> np.ndarray:
    """Corners left of one box after every hit inside it has split it, without covered ones."""
    live = corner[None, :]
    for h in hits:
        holds = ((h < live) | ((live == INF) & (h == INF))).all(axis=1)
        if not holds.any():
            continue
        parts = np.repeat(live[holds], len(h), axis=0)
        parts[np.arange(len(parts)), np.tile(np.arange(len(h)), holds.sum())] = np.tile(h, holds.sum())
        live = np.unique(np.concatenate([live[~holds], parts]), axis=0)
        if len(live) > 1:
            covered = np.zeros(len(live), bool)
            for i in range(len(live)):
                up = (live >= live[i]).all(axis=1)
                up[i] = False
                covered[i] = (up & ~covered).any()
            live = live[~covered]
    return live


def split_all_boxes(table: pa.Table) -> pa.Table:
    corner = np.array(table["hi"][0].as_py())
    live = _split_by_all(corner, np.array(table["point"].to_pylist()))
    return pa.table({"hi": pa.array(live.tolist(), pa.list_(pa.float64()))})


def meeting(points: DataFrame, boxes: DataFrame, cuts: list[float], few: str | None) -> DataFrame:
    """Pairs of a point and a box that holds it.

    `few` names the side that is small enough to be sent to every task. Otherwise both are met in ranges of the
    first dimension: a box takes part in all ranges its first bound reaches, a point in its own.
    """
    if few:
        left, right = (points, F.broadcast(boxes)) if few == "boxes" else (boxes, F.broadcast(points))
        return left.join(right, inside("hi", "point"))
    place = lambda value: sum((F.when(value > F.lit(c), 1).otherwise(0) for c in cuts), F.lit(0))
    own = points.withColumn("_r", place(F.element_at("point", 1)))
    reach = boxes.withColumn("_r", F.explode(F.sequence(F.lit(0), place(F.element_at("hi", 1)))))
    return own.join(reach, "_r").where(inside("hi", "point")).drop("_r")


def frontier_rounds(df: DataFrame, spec: PreferenceSpec, f: Distance | None = None, dups: str = "split_all", max_rounds: int = 200, broadcast_boxes: int = 20_000, ranges: int = 64) -> DataFrame:
    """The frontier rows of `df`.

    A round joins the boxes with the points, takes the nearest point of each, drops repeated ones and splits. Up to
    `broadcast_boxes` (counted each round) the boxes, and the hits, are sent to every task; beyond that they meet in
    ranges of the first dimension. dups: `split_all` or `after`.
    """
    spark = df.sparkSession
    f = f or Sum()
    lo, hi = bounds(df, spec)
    keys = key_rows(df, spec).select(*spec.keys)
    point = F.array(*spec.keys)
    points = materialize(keys.distinct().select(*spec.keys, point.alias("point"), order_key(f, spec, lo, hi).alias("rank")), "points")
    cuts = sorted(set(points.agg(F.percentile_approx(spec.keys[0], [i / ranges for i in range(1, ranges)], 10_000)).first()[0] or []))
    boxes = spark.createDataFrame([(0, [INF] * spec.d)], BOX_SCHEMA)
    found = spark.createDataFrame([], "point array<double>")
    number = 1
    for _ in range(max_rounds):
        small = number <= broadcast_boxes
        best = meeting(points, boxes, cuts, "boxes" if small else None).groupBy("box_id").agg(F.min("rank").alias("best"))
        hits = materialize(best.select("box_id", F.array(*(F.col(f"best.{k}") for k in spec.keys)).alias("point")), "hits")
        fresh = hits.select("point").distinct()
        if fresh.isEmpty():
            break
        found = materialize(found.unionByName(fresh.join(found, "point", "left_anti")), "found")
        if dups == "after":
            children = split_df(boxes, hits).select("hi")
        else:
            # empty boxes go; the others meet every hit inside them
            live = boxes.join(hits.select("box_id"), "box_id", "left_semi")
            children = meeting(fresh, live, cuts, "points" if small else None).groupBy("box_id").applyInArrow(split_all_boxes, "hi array<double>")
        children = materialize(_maximal(materialize(children, "children"), spec, broadcast_boxes), "boxes")
        boxes = children.select(F.xxhash64("hi").alias("box_id"), "hi")
        number = boxes.count()
    else:
        raise RuntimeError("rounds did not settle; raise max_rounds")
    return fetch(df, spec, found.select(*(F.element_at("point", i + 1).alias(k) for i, k in enumerate(spec.keys))))


def _maximal(corners: DataFrame, spec: PreferenceSpec, one_task: int) -> DataFrame:
    """Corners not covered by another: the frontier of the corners for the largest bounds."""
    lowered = corners.select(*(F.lit(0.0) - F.element_at("hi", i + 1).alias(k) for i, k in enumerate(spec.keys))).toDF(*spec.keys)
    partial = _locally(lowered, spec, _solver(spec.d, running_frontier))
    best = merge_partials(partial, spec, one_task)
    return best.select(F.array(*(F.lit(0.0) - F.col(k) for k in spec.keys)).alias("hi"))
