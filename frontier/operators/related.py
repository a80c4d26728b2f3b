"""Related problems: convex hull and outline of points in the plane, positions as of a time, a frontier aggregate."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from frontier.functions.kernels import local_frontier, ship
from frontier.functions.prefs import prefer
from frontier.operators.batch import frontier_two_phase

ship(__name__)


def outline_2d(df: DataFrame, x: str, y: str) -> DataFrame:
    """Rows on one of the four frontiers of the plane: what is seen from the four corners. Rows on several count once."""
    marked = None
    for gx in ("min", "max"):
        for gy in ("min", "max"):
            part = frontier_two_phase(df.select(x, y).distinct(), prefer(order=[(x, gx), (y, gy)]))
            marked = part if marked is None else marked.unionByName(part)
    corners = marked.distinct().select(F.col(x).alias("_x"), F.col(y).alias("_y"))
    return df.join(corners, (F.col("_x") == df[x]) & (F.col("_y") == df[y]), "left_semi")


def monotone_chain(points: np.ndarray) -> np.ndarray:
    """Hull corners, counter-clockwise from the leftmost point; points on edges are left out."""
    points = np.unique(points, axis=0)
    if len(points) < 3:
        return points

    def half(rows):
        chain: list = []
        for p in rows:
            while len(chain) > 1 and (chain[-1][0] - chain[-2][0]) * (p[1] - chain[-2][1]) - (chain[-1][1] - chain[-2][1]) * (p[0] - chain[-2][0]) <= 0:
                chain.pop()
            chain.append(p)
        return chain[:-1]

    return np.array(half(points) + half(points[::-1]))


def convex_hull_2d(df: DataFrame, x: str, y: str) -> DataFrame:
    """Corners of the convex hull in order: hulls of partitions, then the hull of those (corners lie on the outline)."""
    points = df.select(F.col(x).cast("double").alias("x"), F.col(y).cast("double").alias("y")).dropna()

    def work(batches):
        hull = np.zeros((0, 2))
        for b in batches:
            hull = monotone_chain(np.concatenate([hull, np.column_stack([b.column(0).to_numpy(), b.column(1).to_numpy()])]))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(hull))), pa.array(hull[:, 0].copy()), pa.array(hull[:, 1].copy())], names=["i", "x", "y"])

    first = points.mapInArrow(work, "i long, x double, y double")
    return first.select("x", "y").repartition(1).mapInArrow(work, "i long, x double, y double")


def asof_join(left: DataFrame, right: DataFrame, by: list[str], time: str, columns: list[str], name: str = "asof") -> DataFrame:
    """`left` with a struct `name` of the latest right row (same `by`, time not later), or null: a user's position at event time.

    One shuffle by `by` and one ordered pass; of right rows at the same time the greatest struct counts.
    """
    mark = F.struct(*(F.col(c) for c in columns))
    both = left.select(*by, time, F.struct(*left.columns).alias("_left"), F.lit(None).cast(right.select(mark.alias("x")).schema["x"].dataType).alias("_right"))
    both = both.unionByName(right.select(*by, time, F.lit(None).cast(both.schema["_left"].dataType).alias("_left"), mark.alias("_right")))
    order = Window.partitionBy(*by).orderBy(time, F.col("_left").isNotNull(), "_right").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("_found", F.last("_right", ignorenulls=True).over(order)).where("_left is not null").select("_left.*", F.col("_found").alias(name))


def frontier_agg(goals: list[str]):
    """A grouped aggregate over a column of points (arrays): the frontier of each group as an array of points.

    For groups that fit one task; frontier_by() serves large groups.
    """
    signs = np.array([-1.0 if g == "max" else 1.0 for g in goals])

    def reduce_points(points: pd.Series) -> list:
        rows = np.stack(points.to_numpy()).astype(float) * signs
        return (local_frontier(rows) * signs + 0.0).tolist()

    return F.pandas_udf(reduce_points, "array<array<double>>")
