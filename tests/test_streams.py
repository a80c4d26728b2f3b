import datetime as dt
import random

import pytest
from pyspark.sql import functions as F

from frontier.functions.prefs import prefer
from frontier.operators.batch import frontier_two_phase
from frontier.operators.session import OnlineFrontier
from frontier.streaming import streams as S

SPEC = prefer(order=[("value", "max"), ("k", "min")])
START = dt.datetime(2024, 1, 1)


def events(n=300, seed=3):
    rng = random.Random(seed)
    return [(i, START + dt.timedelta(minutes=17 * i), float(rng.randint(0, 60)), float(rng.randint(0, 60))) for i in range(n)]


def fed(spark, rows, path, cuts):
    """A file stream that delivers `rows` in micro-batches cut at `cuts`."""
    schema = "event_id long, ts timestamp, value double, k double"
    edges = [0, *cuts, len(rows)]
    for n, (a, b) in enumerate(zip(edges, edges[1:])):
        spark.createDataFrame(rows[a:b], schema).coalesce(1).write.mode("append").parquet(f"{path}/in/part={n}")
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/in/*")


def test_growing_frontier_equals_the_static_one(spark, tmp_path):
    rows = events()
    stream = fed(spark, rows, tmp_path, [40, 41, 200])
    query = S.stream_frontier(stream, SPEC, f"file://{tmp_path}/state", f"file://{tmp_path}/ckpt")
    query.processAllAvailable()
    query.stop()
    want = frontier_two_phase(spark.createDataFrame(rows, "event_id long, ts timestamp, value double, k double"), SPEC)
    got = S.current(spark, f"file://{tmp_path}/state")
    assert sorted(r.event_id for r in got.collect()) == sorted(r.event_id for r in want.collect())
    assert len(S.versions(spark, f"file://{tmp_path}/state")) >= 2


@pytest.mark.parametrize("slide", [None, "6 hours"])
def test_closed_windows_equal_the_static_answer(spark, tmp_path, slide):
    rows = events()
    # a last event far ahead closes every window of interest
    rows.append((10**6, START + dt.timedelta(days=30), 0.0, 0.0))
    stream = fed(spark, rows, tmp_path, [100, 220, len(rows) - 1])
    query = S.windowed_frontier(stream, SPEC, "ts", "1 day", slide).writeStream.format("memory").queryName(f"w_{slide or 'none'}".replace(" ", "_")).outputMode("append").option("checkpointLocation", f"file://{tmp_path}/ckpt").start()
    query.processAllAvailable()
    query.stop()
    got = spark.table(f"w_{slide or 'none'}".replace(" ", "_")).where(F.col("start") < F.lit(START + dt.timedelta(days=20)))
    static = spark.createDataFrame(rows, "event_id long, ts timestamp, value double, k double")
    want = S.windowed_frontier(static, SPEC, "ts", "1 day", slide).where(F.col("start") < F.lit(START + dt.timedelta(days=20)))
    flat = lambda df: sorted((r.start, tuple(r.point)) for r in df.collect())
    assert flat(got) == flat(want) and flat(want)


def test_following_and_steering(spark, tmp_path, ):
    points = spark.createDataFrame([(i, float(i % 10), float(i // 10), float(i * 7 % 13)) for i in range(100)], "id int, px double, py double, cost double")
    spark.createDataFrame([(START, 2.0, 3.0), (START + dt.timedelta(1), 8.0, 1.0)], "time timestamp, x double, y double").coalesce(1).write.parquet(f"{tmp_path}/pos")
    seen = []
    stream = spark.readStream.schema("time timestamp, x double, y double").parquet(f"{tmp_path}/pos")
    build = lambda p, at: S.near_user(p, at, "px", "py", [("cost", "min")])
    query = S.follow_user(stream, points, build, lambda df, n: seen.append({r.id for r in df.collect()}), f"file://{tmp_path}/c1")
    query.processAllAvailable()
    query.stop()
    assert seen[-1] == {r.id for r in build(points, (8.0, 1.0)).collect()}

    session = OnlineFrontier(points, prefer(min=["px", "cost"], max=["py"]), batch=1)
    spark.createDataFrame([([9.0, 9.0, 1.0],)] * 150 + [([1.0, 2.0, 8.0],)], "point array<double>").coalesce(1).write.parquet(f"{tmp_path}/clicks")
    found, clicked, real = [], [], session.click
    session.click = lambda point, **how: clicked.append(point) or real(point, **how)
    query = S.steer_from_stream(spark.readStream.schema("point array<double>").parquet(f"{tmp_path}/clicks"), session, f"file://{tmp_path}/c2", 2, found.append)
    query.processAllAvailable()
    query.stop()
    assert len(found[0]) >= 2 and len(clicked) == 151


def test_sliding_state_keeps_what_may_come_back(spark):
    rows = spark.createDataFrame([(1, 9.0, 1.0), (2, 5.0, 2.0), (3, 5.0, 0.5)], "id int, value double, expires double")
    kept = {r.id for r in S.sliding_state(rows, prefer(max=["value"]), "expires").collect()}
    assert kept == {1, 2}


def test_sessions_go_on_over_rows_without_a_dimension_and_groups_equal_brute_force(spark):
    import numpy as np

    from frontier.operators.batch import frontier_by

    rows = [(u, f"2024-01-01 00:{m:02d}:00", v, k) for u, m, v, k in [(1, 0, 1.0, 1), (1, 20, None, 5), (1, 40, 2.0, 0), (1, 58, 2.0, 0), (None, 0, 1.0, 1), (None, 30, 5.0, 2), (2, 0, 3.0, 3)]]
    df = spark.createDataFrame(rows, "u int, at string, v double, k int").withColumn("at", F.col("at").cast("timestamp"))
    found = S.session_frontier(df, prefer(order=[("v", "max"), ("k", "min")]), "at", "30 minutes", ["u"])
    text = lambda c: F.date_format(c, "HH:mm").alias(c)
    assert sorted(map(str, found.select("u", text("start"), text("end"), "point").collect())) == sorted(map(str, spark.createDataFrame(
        [(1, "00:00", "01:28", [2.0, 0.0]), (None, "00:00", "00:30", [1.0, 1.0]), (None, "00:30", "01:00", [5.0, 2.0]), (2, "00:00", "00:30", [3.0, 3.0])], "u int, start string, end string, point array<double>").collect()))
    assert not any("FlatMapGroups" in line for line in found._jdf.queryExecution().executedPlan().toString().splitlines())
    rng = np.random.default_rng(2)
    points = rng.integers(0, 9, (400, 3)).astype(float)
    of = rng.integers(0, 30, 400)
    df = spark.createDataFrame([(None if g == 7 else str(g), *p) for g, p in zip(of, points.tolist())], "g string, x double, y double, z double")
    got = {(r.g, r.x, r.y, r.z) for r in frontier_by(df, prefer(min=["x", "y", "z"]), ["g"]).collect()}
    beaten = ((points[None] <= points[:, None]).all(2) & (points[None] < points[:, None]).any(2) & (of[None] == of[:, None])).any(1)
    assert got == {(None if g == 7 else str(g), *p) for g, p in zip(of[~beaten], points[~beaten].tolist())}
