"""Frontiers that follow a stream: growing, windowed, and for a moving or choosing user.

A growing frontier may lose rows as better ones arrive, so it is an update of the whole
answer; results are final only for windows that the watermark has passed.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from frontier.functions.kernels import local_frontier, ship
from frontier.functions.prefs import PreferenceSpec, prefer, with_keys
from frontier.operators.batch import frontier_by, frontier_two_phase, group_keys
from frontier.operators.points import distance_to

ship(__name__)


def versions(spark: SparkSession, path: str) -> list[int]:
    """Batch ids with a complete state under `path`."""
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs
    root = hadoop.Path(path)
    fs = root.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(root):
        return []
    names = [s.getPath() for s in fs.listStatus(root) if s.getPath().getName().startswith("v=")]
    return sorted(int(p.getName()[2:]) for p in names if fs.exists(hadoop.Path(p, "_SUCCESS")))


def current(spark: SparkSession, path: str) -> DataFrame | None:
    have = versions(spark, path)
    return spark.read.parquet(f"{path}/v={have[-1]}") if have else None


def stream_frontier(sdf: DataFrame, spec: PreferenceSpec, state: str, checkpoint: str):
    """Keep the frontier of everything that has arrived as versioned Parquet under `state`.

    A batch starts from the last version before its own id, so a repeated batch gives the same
    version again: the state is exactly-once.
    """

    def merge(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        before = [v for v in versions(spark, state) if v < number]
        rows = batch.unionByName(spark.read.parquet(f"{state}/v={before[-1]}")) if before else batch
        frontier_two_phase(rows, spec).write.mode("overwrite").parquet(f"{state}/v={number}")

    return sdf.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).start()


def windowed_frontier(sdf: DataFrame, spec: PreferenceSpec, time: str, length: str, slide: str | None = None, by: list[str] = (), late: str = "1 hour") -> DataFrame:
    """Frontier points of each tumbling or sliding (`slide`) window, per group of `by`: start, end, by..., point.

    `point` is the array of the dimensions' values (as doubles). On a stream the state of a window is
    its frontier so far, a window is emitted once the watermark has passed its end, and rows for
    closed windows are dropped. On a table the result is what a replay of its rows must give.
    """
    d = spec.d
    signs = [-1.0 if p.goal == "max" else 1.0 for p in spec.dims]
    window = F.window(time, length, slide) if slide else F.window(time, length)
    keyed = with_keys(sdf.withWatermark(time, late) if sdf.isStreaming else sdf, spec)
    flat = keyed.withColumn("_w", window).select(F.col("_w.start").alias("start"), F.col("_w.end").alias("end"), *by, *spec.keys, *([F.col(time).alias("_time")] if sdf.isStreaming else []))
    if not sdf.isStreaming:
        plain = prefer(min=spec.keys)
        found = frontier_by(flat, plain, ["start", "end", *by])
        return found.distinct().select("start", "end", *by, F.array(*(F.col(k) * s + F.lit(0.0) for k, s in zip(spec.keys, signs))).alias("point"))
    names = ["start", "end", *by]
    keys = spec.keys
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in flat.select(*names).schema)

    def update(key, frames, state):
        end_ms = int(pd.Timestamp(key[1]).timestamp() * 1000)
        if state.hasTimedOut:
            rows = np.array(state.get[0]).reshape(-1, d)
            state.remove()
            yield pd.DataFrame([(*key, list(r)) for r in (rows * signs + 0.0).tolist()], columns=[*names, "point"])
            return
        parts = [f[keys].to_numpy(float) for f in frames]
        if end_ms <= state.getCurrentWatermarkMs():
            return
        if state.exists:
            parts.append(np.array(state.get[0]).reshape(-1, d))
        state.update((local_frontier(np.concatenate(parts)).ravel().tolist(),))
        state.setTimeoutTimestamp(end_ms)

    return flat.groupBy(*names).applyInPandasWithState(update, f"{kinds}, point array<double>", "points array<double>", "append", "EventTimeTimeout")


def session_frontier(rows: DataFrame, spec: PreferenceSpec, time: str, gap: str, by: list[str]) -> DataFrame:
    """Frontier points of each session window of a table (closed by a pause of `gap`), per group of `by`."""
    signs = [-1.0 if p.goal == "max" else 1.0 for p in spec.dims]
    at = Window.partitionBy(*by).orderBy(time)
    # sessions are made of all rows, as a row without a dimension goes on with its session; the first row of a group begins one
    opens = F.coalesce(F.col(time) >= F.lag(time).over(at) + F.expr(f"interval {gap}"), F.lit(True))
    opened = rows.where(F.col(time).isNotNull()).withColumn("_opens", F.when(opens, F.col(time)))
    placed = opened.withColumn("_start", F.max("_opens").over(at.rowsBetween(Window.unboundedPreceding, 0)))
    closed = F.max(time).over(Window.partitionBy(*by, "_start")) + F.expr(f"interval {gap}")
    flat = with_keys(placed.withColumn("_end", closed), spec).select("_start", "_end", *by, *spec.keys)
    plain, groups = prefer(min=spec.keys), ["_start", "_end", *by]
    found = group_keys(flat, plain, groups, salts=1)
    return found.select(F.col("_start").alias("start"), F.col("_end").alias("end"), *by, F.array(*(F.col(k) * s + F.lit(0.0) for k, s in zip(plain.keys, signs))).alias("point"))


def sliding_state(rows: DataFrame, spec: PreferenceSpec, expiry: str) -> DataFrame:
    """What a sliding frontier must remember: rows no later-expiring row dominates (expiry is one more dimension)."""
    wider = PreferenceSpec((*spec.dims, *prefer(max=[expiry]).dims), spec.diff, spec.nulls)
    return frontier_two_phase(rows, wider)


def latest_positions(positions: DataFrame, user: str, time: str) -> DataFrame:
    """The last position of each user in a batch."""
    return positions.groupBy(user).agg(F.max_by(F.struct(*positions.columns), time).alias("p")).select("p.*")


def follow_user(positions: DataFrame, points: DataFrame, build: Callable[[DataFrame, tuple[float, float]], DataFrame], sink: Callable[[DataFrame, int], None], checkpoint: str):
    """A new frontier for the newest position of each micro-batch: `build(points, (x, y))` -> result for `sink`.

    `positions` needs columns time, x, y.
    """

    def renew(batch: DataFrame, number: int) -> None:
        at = batch.orderBy(F.desc("time")).select("x", "y").first()
        if at is not None:
            sink(build(points, (float(at.x), float(at.y))), number)

    return positions.writeStream.foreachBatch(renew).option("checkpointLocation", checkpoint).start()


def near_user(points: DataFrame, position: tuple[float, float], x: str, y: str, others: list[tuple[str, str]]) -> DataFrame:
    """Frontier of (distance to the user MIN, others...): the distance is a parameter of the query, not data."""
    wide = points.withColumn("_distance", distance_to(position, x, y))
    return frontier_two_phase(wide, prefer(order=[("_distance", "min"), *others])).drop("_distance")


def steer_from_stream(events: DataFrame, session, checkpoint: str, k: int = 10, sink: Callable[[np.ndarray], None] | None = None):
    """Clicks that arrive as events (column point: array of double) steer a session; k more points after each batch."""

    def steer(batch: DataFrame, number: int) -> None:
        # all of them, a partition at a time: the last click is the one that counts most
        for r in batch.select("point").toLocalIterator():
            session.click(list(r.point))
        found = session.next(k)
        if sink:
            sink(found)

    return events.writeStream.foreachBatch(steer).option("checkpointLocation", checkpoint).start()

