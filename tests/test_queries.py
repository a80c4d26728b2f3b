import duckdb
import pytest

import __spark_entry__ as entry
from frontier import queries as core
from frontier.plans import workloads as W
from frontier.plans.measures import balanced_point, coverage
from frontier.sources.tables import load, read, to_noop, write_hits
from tests.conftest import SMALL

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHECKED = ["w01_hotels", "w02_restaurants", "w03_anti_3d", "w04b_lines_5d", "w07_customers", "w09_outline", "online3d_disjoint", "bitslice_lineitem", "bitslice_approx_as_stated_anti_2d", "window_frontier_events", "groups_by_flag", "nearest_origin", "supersede_boxes", "split_boxes", "online_layout_projected", "online_layout_w02_restaurants", "moving_user_layout", "interaction_rows_before", "session_frontier_events", "convex_hull", "measures_errors", "merge_boxes", "stable_ids", "partition_then_scan_anti_3d", "presorted_anti_3d", "halving_anti_3d"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{SMALL}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_sql(spark, duck, name):
    got, want = core.QUERIES[name](spark, SMALL).toPandas(), duck.execute(core.SQL[name]).df()
    columns = sorted(want.columns)
    assert sorted(got.columns) == columns
    rows = lambda x: sorted(tuple(map(repr, r)) for r in x[columns].astype(object).itertuples(index=False))
    assert [tuple(float(v) if v.replace(".", "").replace("-", "").isdigit() else v for v in r) for r in rows(got)] == [tuple(float(v) if v.replace(".", "").replace("-", "").isdigit() else v for v in r) for r in rows(want)]


def test_boxes_of_all_orders_and_parts_equal_brute_force(spark):
    import numpy as np

    orders = load(spark, SMALL, "orders").selectExpr("o_orderkey AS i", "o_totalprice AS a", "cast(o_custkey % 97 AS double) AS b", "cast(o_orderkey % 89 AS double) AS c").toPandas()
    ids, hi = orders["i"].to_numpy(), orders[["a", "b", "c"]].to_numpy(float)
    covered = [((hi >= h).all(axis=1) & (ids != i) & ((hi > h).any(axis=1) | (ids < i))).any() for i, h in zip(ids, hi)]
    assert {r.box_id for r in core.QUERIES["supersede_boxes"](spark, SMALL).collect()} == set(ids[~np.array(covered)].tolist())
    merged = {r.born: (r.h0, r.h1, r.h2) for r in core.QUERIES["merge_boxes"](spark, SMALL).collect()}
    assert merged == {g: tuple(hi[ids % 7 == g].max(axis=0)) for g in set(ids % 7)}
    assert core.QUERIES["split_boxes"](spark, SMALL).count() == 3 * len(ids)
    parts = load(spark, SMALL, "part").select("p_partkey", "p_retailprice", "p_size").collect()
    pairs = {(x[0], y[0]): x[1] <= y[1] and x[2] >= y[2] and (x[1] < y[1] or x[2] > y[2]) for x in parts for y in parts if x[0] % 100 == y[0] % 100}
    assert {(r.a, r.b): r.beats for r in core.QUERIES["dominates_array"](spark, SMALL).collect()} == pairs


def test_entry_and_registry(spark):
    assert entry.entry(spark).count() == 4
    assert set(core.SQL) <= set(core.QUERIES) and set(core.QUERIES) <= set(entry.queries())


def test_interaction_counts_the_rows_before_the_wanted_one(spark):
    got = {(r.method, r.metric): r.value for r in W.run_interaction(spark, SMALL, d=3, k=2).collect()}
    assert got["nearest_first", "rows_before"] >= 2 + got["nearest_first", "rows_after_click"] > 0
    assert got["min_lists", "rows_before"] > 0 and got["bitslice", "rows_before"] >= 0 and got["nearest_first", "react_seconds"] > 0


def test_growth_of_every_method(spark):
    rows = W.run_growth(spark, SMALL, methods=("two_phase", "min_lists"), kinds=("anti",), small=500, large=2000).collect()
    assert {r.method for r in rows} == {"two_phase", "min_lists"} and all(r.ratio > 0 and r.large_size > 10 for r in rows)


def test_all_subsets_of_five_dimensions(spark):
    assert core.QUERIES["measures_subsets"](spark, SMALL).count() == 31


def test_trends_of_the_experiments(spark):
    variants = {(r.variant, r.metric): r.value for r in W.run_variants(spark, SMALL, points=60).collect()}
    assert variants["split_all", "repeat_hits"] == 0
    assert variants["after", "searches"] >= variants["split_all", "searches"]
    ten = {(r.method, r.metric): r.value for r in W.run_first_ten(spark, SMALL).collect()}
    assert ten["min_lists", "covering_radius"] >= 0 and ten["nearest_first", "covering_radius"] >= 0
    grid = W.run_grid(spark, SMALL, methods=("nearest_first", "two_phase", "halving")).collect()
    assert len({(r.kind, r.size) for r in grid}) == 3


def test_measures_readers_and_sinks(spark, tmp_path):
    import numpy as np

    points = np.array([[0.0, 4.0], [1.0, 1.0], [4.0, 0.0]])
    assert balanced_point(points).tolist() == [1.0, 1.0]
    assert coverage(points, points)["covering_radius"] == 0.0
    part = load(spark, SMALL, "part")
    to_noop(part)
    part.select("p_partkey", "p_size").write.csv(f"{tmp_path}/csv")
    assert read(spark, f"{tmp_path}/csv", "csv", "p_partkey long, p_size int").count() == part.count()
    with pytest.raises(ValueError):
        read(spark, f"{tmp_path}/csv", "csv")
    from frontier.functions.prefs import prefer
    from frontier.operators.session import OnlineFrontier

    session = OnlineFrontier(part, prefer(min=["p_retailprice"], max=["p_size"]))
    assert write_hits(session, f"file://{tmp_path}/hits", 2) == spark.read.parquet(f"{tmp_path}/hits").count() == 5


def test_variants_search_keys_read_once(spark, monkeypatch):
    made, real = [], W.make_searcher
    monkeypatch.setattr(W, "make_searcher", lambda *a: made.append(real(*a)) or made[-1])
    rows = W.run_variants(spark, SMALL, workload="w03_anti_3d", points=5, variants=("after", "split_all")).collect()
    searches = {r.variant: r.value for r in rows if r.metric == "searches"}
    assert len(made) == 1 and made[0].searches == searches["split_all"] and searches["after"] > 0


def test_pairs_of_parts_come_in_runs_that_a_written_result_packs(spark, tmp_path):
    """The pairs grow with the square of the table: their columns have to repeat at short range."""
    rows = spark.range(4000).selectExpr("3 + 100 * id AS p_partkey", "round(900 + pmod(xxhash64(id), 90000) / 100, 2) AS p_retailprice", "cast(1 + pmod(xxhash64(id, 7), 50) as int) AS p_size")
    rows = rows.unionByName(spark.sql("select -103L AS p_partkey, cast(null as double) AS p_retailprice, 3 AS p_size union all select null, 5D, 3"))
    rows.write.parquet(f"file://{tmp_path}/part.parquet")
    core.QUERIES["dominates_array"](spark, f"{tmp_path}").write.parquet(f"file://{tmp_path}/pairs")
    got, size = spark.read.parquet(f"{tmp_path}/pairs"), sum(p.stat().st_size for p in (tmp_path / "pairs").glob("*.parquet"))
    part = spark.read.parquet(f"{tmp_path}/part.parquet")
    want = part.alias("x").crossJoin(part.alias("y")).where("x.p_partkey % 100 = y.p_partkey % 100").selectExpr(
        "x.p_partkey AS a", "y.p_partkey AS b", "x.p_retailprice <= y.p_retailprice and x.p_size >= y.p_size and (x.p_retailprice < y.p_retailprice or x.p_size > y.p_size) AS beats")
    sums = ["count(*)", "sum(a)", "sum(b)", "bit_xor(xxhash64(a, b, beats))", "count_if(beats)", "count(beats)"]
    assert got.selectExpr(*sums).first() == want.selectExpr(*sums).first()
    assert got.count() == 16_000_001 and size < 0.25 * got.count(), size
