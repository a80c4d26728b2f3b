import itertools

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from pyspark.sql import functions as F

from frontier.functions import kernels as K
from frontier.functions.prefs import Custom, Euclid, Lp, MaxNorm, OneDim, Sum, WeightedSum, check_monotone, prefer, weights_from_click, with_keys
from frontier.operators import batch
from frontier.operators.boxes import INF, Box, Worklist, contains, covers, merge_boxes, split, split_orthants, whole
from frontier.operators.nearest import LocalSearcher, SparkSearcher, nearest
from frontier.operators.points import tie_group, with_pid
from frontier.operators.rounds import frontier_rounds
from frontier.operators.session import OnlineFrontier, resume
from frontier.plans.planner import METHODS, choose, explain_frontier, frontier
from frontier.plans.sqlsurface import frontier_sql, parse_dims, register
from frontier.sources.layout import build_layout

F1 = [("A", 2.0, 9.0), ("B", 3.0, 6.0), ("C", 5.0, 5.0), ("D", 4.0, 8.0), ("E", 7.0, 2.0), ("F", 9.0, 1.0), ("G", 8.0, 6.0)]
XY = prefer(min=["x", "y"])
ALL = ["antijoin", "two_phase", "window_scan", "presorted", "halving", "bitslice", "min_lists", "partition_then_scan", "nearest_first"]


def brute(keys: np.ndarray) -> np.ndarray:
    keep = [not any((o <= k).all() and (o < k).any() for o in keys) for k in keys]
    return keys[np.array(keep, bool)] if len(keys) else keys


def ids(df):
    return sorted(r[0] for r in df.collect())


@pytest.fixture(scope="module")
def f1(spark):
    return spark.createDataFrame(F1, "id string, x double, y double")


class Script:
    """A session over plain keys, without Spark."""

    def __new__(cls, keys, d, f=None, **how):
        import types

        keys = np.asarray(keys, float).reshape(-1, d)
        lo, hi = (keys.min(axis=0).tolist(), keys.max(axis=0).tolist()) if len(keys) else ([0.0] * d, [0.0] * d)
        frame = types.SimpleNamespace(sparkSession=None)
        return OnlineFrontier(frame, prefer(min=[f"x{i}" for i in range(d)]), f, searcher=LocalSearcher(keys, None, lo, hi), **how)


@pytest.mark.parametrize("method", ALL)
def test_methods_agree_on_hotels(f1, method):
    assert ids(METHODS[method](f1, XY)) == ["A", "B", "C", "E", "F"]


def test_first_searches_and_emission_order():
    unit = WeightedSum((1.0, 1.0))
    session = Script([r[1:] for r in F1], 2, unit, batch=1, supersede="off")
    found = list(session.stream())
    assert found == [(3.0, 6.0), (2.0, 9.0), (7.0, 2.0), (5.0, 5.0), (9.0, 1.0)]
    assert session.stats()["searches"] == 2 * 5 + 1


def test_min_lists_stop_before_the_last_row(f1):
    lists = batch.MinLists(f1, XY, batch_rows=2)
    assert len(lists.next(10)) == 5 and lists.rows_read < 7


@pytest.mark.parametrize(("dups", "supersede", "searches", "repeats"), [("after", "off", 10, 1), ("split_all", "off", 9, 0), ("split_all", "live", 7, 0)])
def test_point_in_two_boxes(dups, supersede, searches, repeats):
    session = Script([(2, 2, 2), (5, 1, 1)], 3, WeightedSum((1.0, 1.0, 1.0)), dups=dups, supersede=supersede, batch=1)
    assert len(list(session.stream())) == 2
    stats = session.stats()
    assert (stats["searches"], stats["repeat_hits"]) == (searches, repeats)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(*[st.integers(0, 6)] * 3), min_size=0, max_size=40), st.sampled_from(["after", "split_all", "after_merge", "disjoint", "mixed"]), st.sampled_from(["off", "live", "live+done"]), st.integers(1, 8), st.booleans())
def test_every_policy_finds_exactly_the_frontier(rows, dups, supersede, size, merge):
    keys = np.array(rows, float).reshape(-1, 3)
    session = Script(keys, 3, dups=dups, supersede=supersede, batch=size, merge=merge and dups != "disjoint", mix=("count", 3))
    full = brute(np.unique(keys, axis=0)) if len(keys) else keys
    for hit in session.stream():
        if dups != "disjoint":
            assert not any((o <= np.array(hit)).all() and (o < np.array(hit)).any() for o in keys)
    assert sorted(map(tuple, session.keys())) == sorted(map(tuple, full))


@settings(max_examples=30, deadline=None)
@given(st.lists(st.tuples(*[st.integers(0, 9)] * 3), min_size=1, max_size=30))
def test_unfound_points_lie_in_live_boxes(rows):
    keys = np.unique(np.array(rows, float), axis=0)
    for dups, supersede in itertools.product(("after", "split_all", "after_merge", "mixed"), ("off", "live", "live+done")):
        session = Script(keys, 3, dups=dups, supersede=supersede, batch=1)
        full = {tuple(r) for r in brute(keys)}
        while len(session.work):
            session._step(1)
            for r in full - set(session.seen.now):
                assert any(contains(b, r) for b in session.work.live.values()), (dups, supersede)


@settings(max_examples=40, deadline=None)
@given(st.lists(st.tuples(st.floats(-5, 5), st.floats(-5, 5)), min_size=1, max_size=30), st.sampled_from([Sum(), Euclid(), Lp(3), MaxNorm(), OneDim(1), WeightedSum((0.0, 1.0))]))
def test_nearest_in_any_box_is_a_frontier_point(rows, f):
    keys = np.array(rows) + 0.0
    searcher = LocalSearcher(keys, None, keys.min(axis=0).tolist(), keys.max(axis=0).tolist())
    searcher.prefer(f)
    for box in (whole(2), Box((keys[0, 0], INF)), Box((INF, keys[-1, 1]))):
        hit = searcher.search([box])[0]
        if hit is not None:
            assert not K.dominated_mask(np.array([hit]), keys).any()


def test_rounding_and_max_norm_ties():
    assert next(Script([(1e16, 0.25), (1e16, 0.5)], 2, WeightedSum((1.0, 1.0))).stream()) == (1e16, 0.25)
    assert (3.0, 3.0) not in list(Script([(3, 3), (3, 1), (2, 3)], 2, MaxNorm()).stream())


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(*[st.integers(0, 5)] * 4), min_size=0, max_size=60), st.integers(1, 9), st.booleans())
def test_kernels_against_brute_force(rows, window, organise):
    keys = np.array(rows, float).reshape(-1, 4)
    want = sorted(map(tuple, np.unique(brute(keys), axis=0))) if len(keys) else []
    assert sorted(map(tuple, K.local_frontier(keys))) == want
    assert sorted(map(tuple, K.window_scan(iter(np.array_split(keys, 3)), 4, window, organise))) == want
    assert sorted(map(tuple, K.halving(keys, 3, organise, leaf=4))) == want
    if len(keys):
        codes = np.unique(keys, axis=0).astype(int)
        assert sorted(map(tuple, codes[~K.bitslice_dominated(codes, K.bitslices(codes))])) == want


def test_box_algebra():
    a, b = Box((4.0, 9.0, 2.0)), Box((7.0, 3.0, 2.0))
    merged = merge_boxes(a, b)
    assert merged.hi == (7.0, 9.0, 2.0) and covers(merged, a) and covers(merged, b)
    assert [c.hi for c in split(whole(2), (3.0, 6.0))] == [(3.0, INF), (INF, 6.0)]
    assert len(split_orthants(whole(3), (1.0, 1.0, 1.0))) == 6
    assert not contains(Box((3.0, INF)), (3.0, 1.0))


def test_worklist_orders_clicks_and_indexes():
    for index in ("none", "sorted", "blocks"):
        work = Worklist(index=index)
        work.push([Box((3.0, INF)), Box((INF, 6.0)), Box((1.0, 1.0))])
        assert [b.hi for b in work.containing((2.0, 5.0))] == [(3.0, INF), (INF, 6.0)]
        assert work.click((5.0, 5.0)) == 1 and work.take(1)[0].hi == (INF, 6.0)


def test_parts_of_boxes_that_hold_the_clicked_point_come_next(spark, tmp_path):
    work = Worklist()
    work.push([Box((3.0, INF)), Box((INF, 6.0)), Box((1.0, 1.0))])
    work.click((5.0, 5.0))
    work.push(split(work.take(1)[0], (7.0, 2.0)))
    assert [b.hi for b in work.take(2)] == [(7.0, 6.0), (3.0, INF)]

    rows = np.random.default_rng(5).dirichlet(np.ones(4), 1500)
    spec = prefer(min=[f"x{i}" for i in range(4)])
    df = spark.createDataFrame(rows.tolist(), ", ".join(f"x{i} double" for i in range(4)))
    wanted = tuple(rows[rows.max(axis=1).argmin()].tolist())
    session = OnlineFrontier(df, spec, batch=1)
    session.next(20)
    session.click(wanted, weigh=True)
    session.next(1)
    session.save(f"file://{tmp_path}/clicked")
    for s in (session, resume(f"file://{tmp_path}/clicked", df, spec)):
        taken, real = [], s.work.take
        s.work.take = lambda k, taken=taken, real=real: taken.append(real(k)) or taken[-1]
        while wanted not in s.emitted:
            s.next(1)
        assert taken and all(contains(b, wanted) for boxes in taken for b in boxes)


def test_weights_from_click_and_monotone_check(f1):
    assert weights_from_click((200.0, 100.0)).weights == (1.0, 2.0)
    assert check_monotone(Euclid(), f1, XY)
    assert not check_monotone(Custom(lambda x: -x[0]), f1, XY)


def test_copies(spark):
    df = spark.createDataFrame([*F1, ("B2", 3.0, 6.0), ("E2", 7.0, 2.0)], "id string, x double, y double")
    for method in ALL:
        assert len(ids(METHODS[method](df, XY))) == 7, method
    assert OnlineFrontier(df, XY, copies="collapse").run().count() == 5
    assert ids(tie_group(df, XY, (3.0, 6.0))) == ["B", "B2"]
    assert with_pid(spark.createDataFrame([(1,), (1,), (2,)], "a int")).select("_pid").distinct().count() == 3


def test_maxima_and_negatives(spark):
    df = spark.createDataFrame([(-5.0, 1.0), (0.0, 4.0), (3.0, 4.0), (2.0, 9.0)], "price double, rating double")
    for method in ALL:
        got = sorted(map(tuple, METHODS[method](df, prefer(min=["price"], max=["rating"])).collect()))
        assert got == [(-5.0, 1.0), (0.0, 4.0), (2.0, 9.0)], method


def test_null_modes_nan_and_infinity(spark):
    rows = [("a", 1.0, 1.0), ("b", None, 0.5), ("c", float("nan"), 0.0), ("d", float("inf"), 3.0), ("e", float("-inf"), 9.0)]
    df = spark.createDataFrame(rows, "id string, x double, y double")
    assert ids(frontier(df, prefer(min=["x", "y"]))) == ["a", "c", "e"]
    assert ids(frontier(df, prefer(min=["x", "y"], nulls="worst"))) == ["a", "c", "e"]
    assert ids(frontier(df, prefer(min=["x", "y"], nulls="incomparable"))) == ["a", "b", "c", "e"]
    for method in ("two_phase", "window_scan", "halving", "min_lists", "nearest_first", "presorted"):
        assert ids(METHODS[method](df, prefer(min=["x", "y"]))) == ["a", "c", "e"], method


@pytest.mark.parametrize("method", ALL)
def test_degenerate_tables(spark, method):
    one = prefer(min=["x"])
    empty = spark.createDataFrame([], "x double, y double")
    assert METHODS[method](empty, XY).count() == 0
    assert METHODS[method](spark.createDataFrame([(1.0, 2.0)], "x double, y double"), XY).count() == 1
    same = spark.createDataFrame([(1.0, 2.0)] * 4, "x double, y double")
    assert METHODS[method](same, XY).count() == 4
    assert METHODS[method](spark.createDataFrame([(2.0,), (1.0,), (1.0,)], "x double"), one).count() == 2


def test_sweep_masks_rounds_and_cluster_search(spark, f1):
    assert ids(batch.frontier_sweep2d(f1, XY, partitions=3)) == ["A", "B", "C", "E", "F"]
    rng = np.random.default_rng(5)
    rows = [tuple(map(float, r)) for r in rng.integers(0, 12, (300, 3))]
    df, spec = spark.createDataFrame(rows, "x double, y double, z double"), prefer(min=["x", "y", "z"])
    want = sorted(r for r in rows if tuple(r) in {tuple(k) for k in brute(np.unique(np.array(rows), axis=0))})
    assert sorted(map(tuple, batch.frontier_two_phase(df, spec, one_task=3).collect())) == want
    assert sorted(map(tuple, frontier_rounds(df, spec).collect())) == want
    lo, hi = [0.0] * 3, [11.0] * 3
    session = OnlineFrontier(df, spec, searcher=SparkSearcher(with_keys(df, spec).select(*spec.keys), spec, lo, hi), spill_after=6)
    assert sorted(map(tuple, session.run().collect())) == want


def test_approximate_slices_err_as_described(spark):
    rows = [("p", 0.505, 0.9), ("b", 0.509, 0.1), ("lo", 0.0, 1.0), ("hi", 1.0, 0.0), ("q", 0.501, 0.101), ("r", 0.502, 0.102)]
    df = spark.createDataFrame(rows, "id string, x double, y double")
    exact = set(ids(frontier(df, XY)))
    certain = set(ids(batch.frontier_bitslice_approx(df, XY, rule="certain")))
    assert exact <= certain
    assert ids(batch.frontier_bitslice_approx(df, XY, rule="certain", refine=True)) == sorted(exact)
    with pytest.raises(ValueError):
        batch.frontier_bitslice(df, XY, max_values=2)


def test_layout_searches_subsets_and_appends(spark, tmp_path):
    rng = np.random.default_rng(2)
    rows = [(i, *map(float, r)) for i, r in enumerate(rng.integers(0, 50, (400, 3)))]
    df, spec = spark.createDataFrame(rows, "id int, x double, y double, z double"), prefer(min=["x", "y"], max=["z"])
    layout = build_layout(df, spec, f"file://{tmp_path}/layout", bits=2)
    session = OnlineFrontier(layout.table(), spec, searcher=layout.searcher())
    assert ids(session.run()) == ids(batch.frontier_two_phase(df, spec))
    assert session.searcher.cells_read > 0
    small = layout.project([0, 2])
    assert ids(OnlineFrontier(small.table(), small.spec, searcher=small.searcher()).run()) == ids(batch.frontier_two_phase(df, small.spec))
    live = {r["_cell"] for r in layout.live_cells().collect()}
    holding = {r["_cell"] for r in layout.rows().join(batch.frontier_two_phase(df, spec).select("id"), "id").collect()}
    assert holding <= live
    layout.append(spark.createDataFrame([(999, -1.0, -1.0, 99.0)], "id int, x double, y double, z double"))
    again = type(layout)(spark, layout.path, spec)
    assert ids(OnlineFrontier(again.table(), spec, searcher=again.searcher()).run()) == [999]
    packed = again.compact(f"file://{tmp_path}/packed")
    assert packed.table().count() == 401 and ids(OnlineFrontier(packed.table(), spec, searcher=packed.searcher()).run()) == [999]


def test_steering_and_resuming_keep_the_result(spark, f1, tmp_path):
    session = OnlineFrontier(f1, XY, batch=1)
    session.next(1)
    session.click((8.0, 1.5), weigh=True)
    assert session.next(1)[0].tolist() in ([7.0, 2.0], [9.0, 1.0])
    session.save(f"file://{tmp_path}/s")
    assert ids(resume(f"file://{tmp_path}/s", f1, XY).run()) == ["A", "B", "C", "E", "F"]
    session.prefer(Euclid())
    assert ids(session.run()) == ["A", "B", "C", "E", "F"] and session.reactions


def test_points_seen_may_go_to_a_table(spark):
    rng = np.random.default_rng(9)
    rows = [(float(x), float(y), float(16 - x - y)) for x, y in rng.integers(0, 9, (14, 2))]
    df, spec = spark.createDataFrame(rows, "x double, y double, z double"), prefer(min=["x", "y", "z"])
    plain, stored = OnlineFrontier(df, spec, dups="after", batch=64), OnlineFrontier(df, spec, dups="after", batch=64, seen_limit=6)
    assert sorted(map(tuple, stored.run().collect())) == sorted(map(tuple, plain.run().collect()))
    assert stored.seen.stored > 0 and stored.emitted == plain.emitted
    assert stored.stats()["repeat_hits"] == plain.stats()["repeat_hits"]


def test_groups_levels_sql_and_planner(spark, f1):
    grouped = spark.createDataFrame([("a", 1.0, 2.0), ("a", 2.0, 3.0), (None, 5.0, 5.0), (None, 4.0, 6.0), ("b", 9.0, 9.0)], "g string, x double, y double")
    assert batch.frontier_by(grouped, XY, ["g"]).count() == 4
    assert {r.level for r in batch.frontier_levels(grouped, XY, ["g"]).collect()} == {0, 1}
    f1.createOrReplaceTempView("hotels")
    assert ids(frontier_sql(spark, "SELECT * FROM hotels PREFER x MIN, y")) == ["A", "B", "C", "E", "F"]
    assert parse_dims("f(a, b) MAX, c") == [("f(a, b)", "max"), ("c", "min")]
    register(spark)
    got = spark.sql("SELECT * FROM frontier(TABLE(hotels) WITH SINGLE PARTITION, 'x MIN, y MIN')").collect()
    assert sorted(tuple(r.point) for r in got) == [(2.0, 9.0), (3.0, 6.0), (5.0, 5.0), (7.0, 2.0), (9.0, 1.0)]
    assert choose(prefer(min=["a", "b"])).method == "sweep2d"
    assert choose(prefer(min=["a", "b", "c"]), limit=5).method == "nearest_first"
    assert choose(prefer(min=list("abcd")), small_domains=True).method == "bitslice"
    assert "two_phase" in explain_frontier(f1, prefer(min=list("abcde")))
    assert choose(prefer(min=list("abc"))).method == "nearest_first" and choose(prefer(min=list("abc")), indexed=False).method == "two_phase"
    assert choose(prefer(min=list("abc")), correlated=True).method == "min_lists"
    assert choose(prefer(min=list("abcd")), limit=3, indexed=False).method == "two_phase"
    assert nearest(f1, XY).count() == 1
    assert frontier(f1, XY, limit=2, method="nearest_first").count() >= 2
    assert ids(frontier(f1, XY, where="id <> 'B'")) == ["A", "C", "D", "E", "F"]


def test_payload_columns_with_odd_names_survive(spark):
    df = spark.createDataFrame([(1.0, 2.0, "a", 5), (3.0, 1.0, "b", 6)], "x double, y double, k0 string, hi int")
    assert frontier(df, XY).columns == df.columns and frontier(df, XY).count() == 2


@pytest.fixture(scope="module")
def cube(spark):
    rng = np.random.default_rng(5)
    rows = [tuple(map(float, r)) for r in rng.integers(0, 12, (300, 3))]
    df, spec = spark.createDataFrame(rows, "x double, y double, z double"), prefer(min=["x", "y", "z"])
    return df, spec, sorted(r for r in rows if tuple(r) in {tuple(k) for k in brute(np.unique(np.array(rows), axis=0))})


@pytest.mark.parametrize("method", [batch.frontier_halving, batch.frontier_presorted, batch.frontier_two_phase, batch.partition_then_scan])
def test_large_merges_in_small(cube, method):
    """The ways taken when partial frontiers outgrow a task, on a small table."""
    df, spec, want = cube
    how = {"chunk_rows": 2, "k": 2} if method is batch.partition_then_scan else {"one_task": 3}
    assert sorted(map(tuple, method(df, spec, **how).collect())) == want


def test_ranges_of_one_value_are_told_apart(spark):
    df = spark.createDataFrame([(1.0, float(i), float(50 - i)) for i in range(50)] + [(1.0, 60.0, 60.0), (2.0, 0.0, 0.0)], "x double, y double, z double")
    for early in (True, False):
        assert batch.frontier_halving(df, prefer(min=["x", "y", "z"]), early=early, one_task=5).count() == 51


@pytest.mark.parametrize("dups", ["split_all", "after"])
def test_rounds_with_more_boxes_than_are_sent(cube, dups):
    df, spec, want = cube
    assert sorted(map(tuple, frontier_rounds(df, spec, dups=dups, broadcast_boxes=4, ranges=5).collect())) == want


def test_rounds_in_five_dimensions(spark):
    rng = np.random.default_rng(8)
    rows = [tuple(map(float, r)) for r in rng.random((60, 5))]
    names = [f"x{i}" for i in range(5)]
    got = frontier_rounds(spark.createDataFrame(rows, ", ".join(f"{n} double" for n in names)), prefer(min=names)).collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, brute(np.array(rows)).tolist()))


@pytest.mark.parametrize("f", [Sum(), WeightedSum((1.0, 0.5, 2.0)), Euclid(), Lp(4), MaxNorm(), OneDim(2)])
def test_a_resumed_session_is_the_saved_one(cube, tmp_path, f):
    df, spec, _ = cube
    how = {"f": f, "where": "x + y > 3", "dups": "after_merge", "supersede": "live+done", "worklist_index": "blocks", "batch": 1}
    whole = OnlineFrontier(df, spec, **how)
    whole.next(10**6)
    session = OnlineFrontier(df, spec, **how)
    session.next(4)
    session.save(f"file://{tmp_path}/s")
    again = resume(f"file://{tmp_path}/s", df, spec)
    assert again.f == f if not isinstance(f, (Sum, Euclid, MaxNorm)) else type(again.f) is type(f)
    assert (again.where, again.dups, again.supersede, again.crossed, len(again.done_boxes)) == (session.where, "after_merge", "live+done", session.crossed, len(session.done_boxes))
    again.next(10**6)
    assert again.emitted == whole.emitted
    assert again.rows().where("x + y <= 3").count() == 0
    with pytest.raises(ValueError, match="bounds"):
        resume(f"file://{tmp_path}/s", df.where("x < 6"), spec)
    with pytest.raises(ValueError, match="saved for"):
        resume(f"file://{tmp_path}/s", df, prefer(min=["x", "y"]))


def test_merging_never_adds_repeats_of_known_points():
    rng = np.random.default_rng(0)
    u = rng.random((4000, 5))
    keys = 0.5 + u - u.mean(axis=1, keepdims=True)
    searches = {}
    for dups in ("after", "after_merge", "split_all"):
        session = Script(keys, 5, dups=dups, batch=1)
        session.next(60)
        searches[dups] = session.stats()
    assert searches["split_all"]["repeat_hits"] == 0 and searches["after"]["searches_per_hit"] < 8 and searches["after_merge"]["searches_per_hit"] < 8
    assert searches["split_all"]["searches"] < searches["after"]["searches"]


@settings(max_examples=40, deadline=None)
@given(st.lists(st.tuples(*[st.sampled_from([1.0, 2.0, 3.0, 5.0, INF])] * 3), min_size=1, max_size=90), st.lists(st.integers(0, 89), max_size=30), st.lists(st.tuples(*[st.sampled_from([0.0, 1.0, 2.5, 4.0])] * 3), min_size=1, max_size=5))
def test_worklist_indexes_follow_changes(corners, drops, points):
    lists = {index: Worklist(index=index) for index in ("none", "sorted", "blocks")}
    boxes = [Box(c) for c in corners]
    for work in lists.values():
        work.push(boxes[: len(boxes) // 2])
        work.remove([boxes[i] for i in drops if i < len(boxes)])
        work.push(boxes[len(boxes) // 2 :])
    for p in points:
        for upto in (None, 3):
            want = [b.number for b in lists["none"].containing(p, upto)]
            assert [b.number for b in lists["sorted"].containing(p, upto)] == want == [b.number for b in lists["blocks"].containing(p, upto)]


def test_spilled_boxes_stay_away_until_a_hit_lies_below(spark):
    work = Worklist(spill_after=8, spark=spark)
    work.push([Box((float(i), float(40 - i))) for i in range(1, 33)])
    away = len(work.parked)
    assert away and len(work) == 32
    near = work.containing((30.5, 1.0))
    assert {b.hi for b in near} == {(31.0, 9.0), (32.0, 8.0)} and 0 < len(work.parked) < away
    assert len(work) == 32


def test_groups_by_time_in_any_zone(spark):
    import datetime as dt

    rows = [(dt.datetime(2024, 3, 10 + i % 2, 5), float(i % 7), float(i * 3 % 7)) for i in range(40)]
    before = spark.conf.get("spark.sql.session.timeZone")
    found = {}
    try:
        for zone in ("UTC", "Etc/UTC", "America/New_York"):
            spark.conf.set("spark.sql.session.timeZone", zone)
            df = spark.createDataFrame([(1710050400000000 + 86400000000 * (i % 2), x, y) for i, (_, x, y) in enumerate(rows)], "us long, x double, y double").selectExpr("timestamp_micros(us) AS t", "x", "y")
            found[zone] = sorted(map(tuple, batch.frontier_by(df, XY, ["t"]).selectExpr("unix_micros(t)", "x", "y").collect()))
    finally:
        spark.conf.set("spark.sql.session.timeZone", before)
    assert found["UTC"] == found["Etc/UTC"] == found["America/New_York"] and found["UTC"]


def test_bit_slices_step_by_step(cube):
    df, spec, want = cube
    rows = df.selectExpr("*", "monotonically_increasing_id() AS at")
    steps = batch.BitSlices(rows, spec, "at", bins=12, rule="as_stated", batch_rows=40)
    first = steps.next(1)
    assert 0 < steps.rows_read < 300 and len(first)
    steps.next(10**6)
    assert sorted(map(tuple, steps.found)) == sorted(set(want)) and steps.done


def test_layout_answers_many_boxes_a_job(cube, tmp_path):
    df, spec, _ = cube
    layout = build_layout(df, spec, f"file://{tmp_path}/l", bits=2)
    boxes = [Box((float(a), float(b), INF)) for a in (1, 3, 6, 12) for b in (2, 7, 12)]
    some, many = layout.searcher(), layout.searcher()
    some.cells = None
    keys = np.unique(np.array(df.collect()), axis=0)
    local = LocalSearcher(keys, None, some.lo, some.hi)
    for s in (some, many, local):
        s.prefer(Euclid())
    got = many.search(boxes)
    assert got == some.search(boxes) == local.search(boxes) and many.jobs < some.jobs and many.rows_read < 300 * len(boxes)


def test_covered_boxes_with_large_and_infinite_bounds(spark):
    from frontier.operators.boxes import drop_covered_df

    rng = np.random.default_rng(4)
    hi = np.concatenate([rng.integers(1, 40, (150, 3)) * 1e6, np.full((1, 3), 1.0), [[np.inf, 2e6, 1e6], [np.inf, 2e6, 2e6]]])
    got = {r.box_id for r in drop_covered_df(spark.createDataFrame([(i, h) for i, h in enumerate(hi.tolist())], "box_id long, hi array<double>").repartition(6)).collect()}
    want = {i for i, h in enumerate(hi) if not ((hi >= h).all(axis=1) & (np.arange(len(hi)) != i) & ((hi > h).any(axis=1) | (np.arange(len(hi)) < i))).any()}
    assert got == want


def _beaten(rows, by):
    return ((by[None] <= rows[:, None]).all(axis=2) & (by[None] < rows[:, None]).any(axis=2)).any(axis=1)


def test_bits_of_ranks_equal_comparisons_of_values():
    rng = np.random.default_rng(7)
    for d, top in ((1, 3), (2, 40), (3, 6), (5, 10**6)):
        rows, by = (np.floor(rng.random((n, d)) * top) for n in (600, 900))
        rows[:50] = by[:50]
        rows[0, 0], rows[5], by[7, 0], by[8, 0] = np.inf, np.nan, np.nan, -np.inf
        assert (K.beaten_by_bits(rows, by) == _beaten(rows, by)).all() and (K.dominated_mask(rows, by) == _beaten(rows, by)).all()
        points = by[9:]
        whole = np.unique(points, axis=0)
        want = whole[~_beaten(whole, whole)]
        assert (np.unique(batch.running_frontier(iter(np.array_split(points, 20)), rows=100), axis=0) == want).all()


def test_slices_hold_any_number_of_tuples(spark):
    rng = np.random.default_rng(3)
    df = spark.createDataFrame([(str(i), float(a), float(b), float(c)) for i, (a, b, c) in enumerate(rng.integers(0, 30, (400, 3)))], "id string, x double, y double, z double")
    spec = prefer(min=["x", "y", "z"])
    want = sorted(r.id for r in batch.frontier_antijoin(df, spec).collect())
    for cells in (4, 200_000):
        assert sorted(r.id for r in batch.frontier_bitslice(df, spec, max_cells=cells).collect()) == want
        for rule in ("as_stated", "certain"):
            few = batch.frontier_bitslice_approx(df, spec, bins=12, rule=rule, max_cells=cells)
            codes = np.minimum(11, np.floor(np.array(df.select("x", "y", "z").collect()) / 29 * 11))
            lost = _beaten(codes, codes) if rule == "as_stated" else (codes[None] < codes[:, None]).all(axis=2).any(axis=1)
            assert sorted(int(r.id) for r in few.collect()) == np.flatnonzero(~lost).tolist()


def test_ordered_methods_lose_no_row_of_an_equal_place(spark):
    rng = np.random.default_rng(5)
    points = rng.integers(0, 30, (300, 3)).astype(float)
    df = spark.createDataFrame([(i // 50, *p) for i, p in enumerate(points.tolist())], "place long, x double, y double, z double")
    spec = prefer(min=["x", "y", "z"])
    whole = np.unique(points, axis=0)
    want = whole[~_beaten(whole, whole)]
    slices = batch.BitSlices(df, spec, "place", bins=30, max_cells=5, batch_rows=7)
    slices.next(10**9)
    assert set(map(tuple, want)) <= set(map(tuple, slices.found)) and slices.rows_read == len(whole)
    lists = batch.MinLists(df, spec, batch_rows=7)
    lists.next(10**9)
    assert sorted(map(tuple, lists.found)) == sorted(map(tuple, want))


def test_a_search_over_many_keys_leaves_dominated_ones_out_first(spark):
    from frontier.operators.nearest import make_searcher

    rng = np.random.default_rng(6)
    df = spark.createDataFrame(rng.random((500, 3)).tolist(), "x double, y double, z double")
    spec = prefer(min=["x", "y", "z"])
    assert isinstance(make_searcher(df, spec, 1200), LocalSearcher) and isinstance(make_searcher(df, spec, 3), SparkSearcher)
    want = sorted(map(tuple, batch.frontier_antijoin(df, spec).collect()))
    for dups in ("after", "after_merge", "mixed", "disjoint"):
        assert sorted(map(tuple, OnlineFrontier(df, spec, dups=dups, local_values=1200).run().collect())) == want


def test_dominance_of_arrays_runs_as_generated_code_with_the_same_cases(spark):
    from frontier.functions.prefs import dominates_array

    cases = [([1.0, 2.0], [1.0, 3.0]), ([1.0, 3.0], [1.0, 3.0]), ([1.0, 3.0], [2.0, 2.0]), ([1.0, None], [2.0, 2.0]), ([3.0, None], [2.0, 2.0]), ([1.0], [2.0, 2.0]), (None, [1.0, 1.0]), ([1.0, 2.0, 3.0], [3.0, 1.0, 9.0]), ([float("nan"), 2.0], [1.0, 1.0])]
    df = spark.createDataFrame(cases, "a array<double>, b array<double>")
    keyed = lambda c: f"zip_with({c}, array(1D, -1D), (v, s) -> v * s)"
    got = df.select(dominates_array("a", "b", ["min", "max"]).alias("d")).collect()
    spark.createDataFrame(cases, "a array<double>, b array<double>").createOrReplaceTempView("cases_of_arrays")
    want = spark.sql(f"select forall(p, q -> q.x <= q.y) and exists(p, q -> q.x < q.y) as d from (select arrays_zip(x, y) as p from (select {keyed('a')} as x, {keyed('b')} as y from cases_of_arrays))").collect()
    assert [r.d for r in got] == [r.d for r in want]
    fixed = spark.range(3).select(dominates_array(F.array(F.col("id").cast("double"), F.lit(1.0)), F.array(F.lit(2.0), F.lit(1.0)), ["min", "max"]).alias("d"))
    assert "forall" not in fixed._jdf.queryExecution().optimizedPlan().toString()


def test_top_n_orders_copies_by_their_other_columns(spark):
    df = spark.createDataFrame([(9 - i, 1.0, 1.0) for i in range(9)], "id long, x double, y double").repartition(3)
    from frontier.operators.nearest import nearest_k

    assert [r.id for r in nearest_k(df, XY, 4).collect()] == [1, 2, 3, 4]


def test_click_weights_of_rows_equal_the_weights_of_a_click(spark):
    from frontier.functions.prefs import click_weights

    rows = [(2.0, 30.0), (5.0, 10.0), (2.0, 10.0), (9.0, 50.0), (3.0, 50.0)]
    spec = prefer(min=["x"], max=["y"])
    got = click_weights(spark.createDataFrame(rows, "x double, y double"), spec).collect()
    assert [(r.w0, r.w1) for r in got] == [weights_from_click((r.x, -r.y), (2.0, -50.0), (7.0, 40.0)).weights for r in got]
