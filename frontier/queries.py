"""The query registry: every method, variant, baseline, measure and workload over the given tables, with SQL where SQL can say it."""

from __future__ import annotations

import itertools
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from frontier.functions.prefs import Euclid, Lp, MaxNorm, OneDim, Sum, WeightedSum, bounds, click_weights, dominates_array, key_rows, prefer
from frontier.operators import batch
from frontier.operators.boxes import INF, Box, drop_covered_df, merge_df, split_df
from frontier.operators.nearest import SparkSearcher, nearest_in_box, nearest_in_boxes, nearest_k
from frontier.operators.points import dims_of_array, distance_to, materialize, ordinal, shared_path, with_pid
from frontier.operators.related import asof_join, convex_hull_2d, frontier_agg, outline_2d
from frontier.operators.rounds import frontier_rounds
from frontier.operators.session import OnlineFrontier, resume
from frontier.plans import workloads as W
from frontier.plans.planner import frontier
from frontier.plans.sqlsurface import frontier_sql
from frontier.plans.workloads import WORKLOADS, frontier_oracle, nearest_sql
from frontier.sources.layout import build_layout
from frontier.sources.tables import load
from frontier.streaming.streams import near_user, session_frontier, windowed_frontier

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


def over(workload: str, method: Callable, **how) -> Query:
    """The frontier of a workload by one method, in the workload's columns."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        df, spec = WORKLOADS[workload](spark, sf_dir)
        return method(df, spec, **how).select(*WORKLOADS[workload].out)

    return run


def oracle_of(workload: str) -> str:
    w = WORKLOADS[workload]
    return frontier_oracle(w.source, w.dims, w.out, w.diff)


def online(df, spec, **how):
    return OnlineFrontier(df, spec, **how).run()


# --- every workload through the front door, and through each method that suits it ---------------

for _name in WORKLOADS:
    add(_name, over(_name, frontier), oracle_of(_name))

METHODS = {
    "window_scan": batch.frontier_window_scan, "presorted": batch.frontier_presorted, "halving": batch.frontier_halving,
    "min_lists": batch.frontier_min_lists, "two_phase": batch.frontier_two_phase, "partition_then_scan": batch.partition_then_scan,
}
for _name, _method in METHODS.items():
    for _w, _tag in (("w01b_hotels_large", "lineitem_2d"), ("w04b_lines_5d", "lineitem_5d"), ("w03_anti_3d", "anti_3d"), ("w06_small_domains", "small_domains")):
        add(f"{_name}_{_tag}", over(_w, _method), oracle_of(_w))

add("antijoin_part", over("w01_hotels", batch.frontier_antijoin), oracle_of("w01_hotels"))
add("antijoin_supplier", over("w08_sites", batch.frontier_antijoin), oracle_of("w08_sites"))
for _w, _tag in (("w01_hotels", "part"), ("w01b_hotels_large", "lineitem"), ("w01c_recent_cheap", "orders"), ("w03_anti_2d", "anti")):
    add(f"sweep2d_{_tag}", over(_w, batch.frontier_sweep2d), oracle_of(_w))
    add(f"online2d_{_tag}", over(_w, online), oracle_of(_w))
add("window_scan_bounded_5d", over("w04b_lines_5d", batch.frontier_window_scan, window_rows=40), oracle_of("w04b_lines_5d"))
add("window_scan_unorganised_5d", over("w04b_lines_5d", batch.frontier_window_scan, self_organise=False), oracle_of("w04b_lines_5d"))
add("halving_two_way_5d", over("w04b_lines_5d", batch.frontier_halving, ways=2), oracle_of("w04b_lines_5d"))
add("halving_late_5d", over("w04b_lines_5d", batch.frontier_halving, early=False), oracle_of("w04b_lines_5d"))
add("bitslice_lineitem", over("w06_small_domains", batch.frontier_bitslice), oracle_of("w06_small_domains"))
add("bitslice_coded", over("w03b_coded_indep_3d", batch.frontier_bitslice), oracle_of("w03b_coded_indep_3d"))
add("two_phase_masks_5d", over("w03_anti_5d", batch.frontier_two_phase, one_task=500), oracle_of("w03_anti_5d"))


def _approx_oracle(workload: str, rule: str, refine: bool = False, bins: int = 101) -> str:
    """Bin-wise dominance under either rule, on the bins of the bounds."""
    w = WORKLOADS[workload]
    keys = [f"({'-' if g == 'max' else ''}({c})::DOUBLE)" for c, g in w.dims]
    d = len(keys)
    binned = ", ".join(f"least({bins - 1}, floor((k{i} - min(k{i}) OVER ()) / (max(k{i}) OVER () - min(k{i}) OVER ()) * {bins - 1}))::INT AS b{i}" for i in range(d))
    if rule == "certain":
        beaten = " AND ".join(f"y.b{i} < x.b{i}" for i in range(d))
    else:
        beaten = " AND ".join(f"y.b{i} <= x.b{i}" for i in range(d)) + " AND (" + " OR ".join(f"y.b{i} < x.b{i}" for i in range(d)) + ")"
    cells = ", ".join(f"b{i}" for i in range(d))
    kept = f"""
WITH p AS MATERIALIZED (SELECT *, {binned} FROM (SELECT *, {", ".join(f"{k} AS k{i}" for i, k in enumerate(keys))} FROM ({w.source}))),
t AS MATERIALIZED (SELECT DISTINCT {cells} FROM p),
u AS MATERIALIZED (SELECT * FROM t x WHERE NOT EXISTS (SELECT 1 FROM t y WHERE {beaten})),
f AS MATERIALIZED (SELECT p.* FROM p JOIN u USING ({cells}))
SELECT {", ".join(w.out)} FROM f"""
    if not refine:
        return kept
    exact = " AND ".join(f"y.k{i} <= x.k{i}" for i in range(d)) + " AND (" + " OR ".join(f"y.k{i} < x.k{i}" for i in range(d)) + ")"
    return kept + f" x WHERE NOT EXISTS (SELECT 1 FROM f y WHERE {exact})"


for _rule in ("as_stated", "certain"):
    for _w, _tag in (("w03_anti_2d", "anti_2d"), ("w03_indep_3d", "indep_3d")):
        add(f"bitslice_approx_{_rule}_{_tag}", over(_w, batch.frontier_bitslice_approx, rule=_rule), _approx_oracle(_w, _rule))
add("bitslice_approx_refined_anti_2d", over("w03_anti_2d", batch.frontier_bitslice_approx, rule="certain", refine=True), oracle_of("w03_anti_2d"))

# --- nearest-first and its variants ------------------------------------------------------------

for _tag, _how in {
    "after": {"dups": "after"}, "split_all": {"dups": "split_all"}, "after_merge": {"dups": "after_merge"},
    "merge_split_all": {"dups": "split_all", "merge": True}, "mixed_size": {"dups": "mixed", "mix": ("size", 200)}, "mixed_share": {"dups": "mixed", "mix": ("share", 0.2)},
    "mixed_count": {"dups": "mixed", "mix": ("count", 50)}, "supersede_done": {"dups": "split_all", "supersede": "live+done"}, "lifo": {"order": "lifo"}, "best_first": {"order": "best"},
    "random": {"order": "random"}, "sorted_index": {"worklist_index": "sorted"}, "block_index": {"worklist_index": "blocks"},
}.items():
    add(f"onlined_{_tag}_5d", over("w04b_lines_5d", online, **_how), oracle_of("w04b_lines_5d"))
add("online4d_split_all_plain", over("w04c_lines_4d", online, dups="split_all", supersede="off"), oracle_of("w04c_lines_4d"))
for _tag, _how in {"disjoint": {"dups": "disjoint"}, "spill": {"spill_after": 12}, "euclid": {"f": Euclid()}, "lp": {"f": Lp(3)}, "maxnorm": {"f": MaxNorm()}, "onedim": {"f": OneDim(1)}, "weighted": {"f": WeightedSum((1.0, 0.0, 2.0))}}.items():
    add(f"online3d_{_tag}", over("w02_restaurants", online, **_how), oracle_of("w02_restaurants"))


def online_cluster(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Searches as aggregates on the cluster instead of over keys held on the driver."""
    df, spec = WORKLOADS["w01b_hotels_large"](spark, sf_dir)
    lo, hi = bounds(df, spec)
    return OnlineFrontier(df, spec, searcher=SparkSearcher(key_rows(df, spec), spec, lo, hi)).run().select(*WORKLOADS["w01b_hotels_large"].out)


def online_layout(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Searches by branch and bound over a clustered layout, seen over two of its five dimensions."""
    df, spec = WORKLOADS["w04b_lines_5d"](spark, sf_dir)
    layout = build_layout(df, spec, shared_path(spark, "layout")).project([0, 1])
    return OnlineFrontier(layout.table(), layout.spec, searcher=layout.searcher()).run().select(*WORKLOADS["w01b_hotels_large"].out)


def online_steered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clicks and changed weights reorder the results, never the set."""
    df, spec = WORKLOADS["w04c_lines_4d"](spark, sf_dir)
    session = OnlineFrontier(df, spec)
    session.next(5)
    session.click((2000.0, 40.0, 0.05, 0.02), weigh=True)
    session.next(5)
    session.prefer(Euclid())
    return session.run().select(*WORKLOADS["w04c_lines_4d"].out)


def online_resumed(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, spec = WORKLOADS["w04c_lines_4d"](spark, sf_dir)
    path = shared_path(spark, "session")
    session = OnlineFrontier(df, spec)
    session.next(10)
    session.save(path)
    return resume(path, df, spec).run().select(*WORKLOADS["w04c_lines_4d"].out)


add("online_cluster_lineitem", online_cluster, oracle_of("w01b_hotels_large"))
add("online_layout_projected", online_layout, oracle_of("w01b_hotels_large"))
add("online_steered_4d", online_steered, oracle_of("w04c_lines_4d"))
add("online_resumed_4d", online_resumed, oracle_of("w04c_lines_4d"))
add("rounds_lineitem_2d", over("w01b_hotels_large", frontier_rounds), oracle_of("w01b_hotels_large"))
add("rounds_after_part", over("w01_hotels", frontier_rounds, dups="after"), oracle_of("w01_hotels"))

# --- nearest points ---------------------------------------------------------------------------

add("nearest_origin", over("w02_restaurants", lambda df, spec: nearest_in_box(df, spec, Box((INF,) * 3))), nearest_sql(WORKLOADS["w02_restaurants"]))
add("nearest_in_box", over("w01b_hotels_large", lambda df, spec: nearest_in_box(df, spec, Box((2000.0, -5.0)))), nearest_sql(WORKLOADS["w01b_hotels_large"], {0: 2000.0, 1: -5.0}))
add("top_n_part", over("w01_hotels", nearest_k, k=20, f=OneDim(0)), "SELECT p_partkey, p_retailprice, p_size FROM part ORDER BY (p_retailprice - (SELECT min(p_retailprice) FROM part)), p_retailprice, -p_size LIMIT 20")


def nearest_boxes_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The nearest point of ten boxes in one scan: box number and its keys."""
    df, spec = WORKLOADS["w01b_hotels_large"](spark, sf_dir)
    lo, hi = bounds(df, spec)
    boxes = [Box((1000.0 + 500.0 * i, -float(i))) for i in range(10)]
    hits = nearest_in_boxes(key_rows(df, spec), spec, boxes, Sum(), lo, hi)
    return spark.createDataFrame([(i, h[0], -h[1]) for i, h in enumerate(hits) if h], "box int, price double, quantity double")


add("nearest_boxes_batch", nearest_boxes_batch, """
WITH p AS (SELECT l_extendedprice AS k0, -l_quantity AS k1 FROM lineitem), m AS (SELECT min(k0) a0, max(k0) b0, min(k1) a1, max(k1) b1 FROM p),
b AS (SELECT i, 1000.0 + 500.0 * i AS h0, -i AS h1 FROM range(10) t(i))
SELECT i::INT AS box, k0 AS price, -k1 AS quantity FROM b, p, m WHERE k0 < h0 AND k1 < h1
QUALIFY row_number() OVER (PARTITION BY i ORDER BY (k0 - a0) / (b0 - a0) + (k1 - a1) / (b1 - a1), k0, k1) = 1
""")

# --- boxes as tables -----------------------------------------------------------------------------

BOXES = "SELECT o_orderkey AS box_id, [o_totalprice, (o_custkey % 97)::DOUBLE, (o_orderkey % 89)::DOUBLE] AS hi FROM orders"


def _boxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders").selectExpr("o_orderkey AS box_id", "array(o_totalprice, cast(o_custkey % 97 AS double), cast(o_orderkey % 89 AS double)) AS hi")


def _spread(df: DataFrame) -> DataFrame:
    return df.select(*(c for c in df.columns if c != "hi"), *(F.element_at("hi", i + 1).alias(f"h{i}") for i in range(3)))


add("supersede_boxes", lambda spark, sf: drop_covered_df(_boxes(spark, sf)).select("box_id"), f"""
WITH b AS (SELECT box_id, hi[1] AS h0, hi[2] AS h1, hi[3] AS h2 FROM ({BOXES}))
SELECT box_id FROM b WHERE NOT EXISTS (SELECT 1 FROM b o WHERE o.h0 >= b.h0 AND o.h1 >= b.h1 AND o.h2 >= b.h2 AND o.box_id <> b.box_id
  AND (o.h0 > b.h0 OR o.h1 > b.h1 OR o.h2 > b.h2 OR o.box_id < b.box_id))
""")
add("merge_boxes", lambda spark, sf: _spread(merge_df(_boxes(spark, sf).withColumn("born", F.col("box_id") % 7), ["born"])), f"SELECT box_id % 7 AS born, max(hi[1]) AS h0, max(hi[2]) AS h1, max(hi[3]) AS h2 FROM ({BOXES}) GROUP BY 1")
add("split_boxes", lambda spark, sf: _spread(split_df(_boxes(spark, sf), _boxes(spark, sf).select("box_id", F.transform("hi", lambda h: h / 2).alias("point")))), f"""
SELECT box_id AS parent, d::INT AS dim, CASE WHEN d = 0 THEN hi[1] / 2 ELSE hi[1] END AS h0, CASE WHEN d = 1 THEN hi[2] / 2 ELSE hi[2] END AS h1, CASE WHEN d = 2 THEN hi[3] / 2 ELSE hi[3] END AS h2
FROM ({BOXES}), range(3) t(d)
""")


def _array_dominance(spark: SparkSession, sf_dir: str, run: int = 168, deals: int = 8) -> DataFrame:
    """Whether part a beats part b, for all pairs whose keys agree modulo 100.

    The pairs grow with the square of the table. They come run by run: up to `run` parts b, alike in
    size and price, against one part a after the other, so that columns repeat at short range and a
    written result stays small (Parquet packs up to 504 values at a time; a run divides them). The parts a of a group are dealt over `deals` places, with the runs,
    and as small tables make many pairs the number of tasks is fixed.
    """
    part = load(spark, sf_dir, "part").selectExpr("p_partkey % 100 AS g", "p_partkey", "p_retailprice", "p_size")
    at = F.row_number().over(Window.partitionBy("g").orderBy("p_size", "p_retailprice", "p_partkey"))
    runs = part.where("g is not null").withColumn("at", at).groupBy("g", F.expr(f"(at - 1) div {run}").alias("r")).agg(F.sort_array(F.collect_list(F.struct("p_size", "p_retailprice", "p_partkey"))).alias("run"))
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    runs = runs.withColumn("deal", F.explode(F.sequence(F.lit(0), F.lit(deals - 1)))).repartition(tasks, "g", "deal")
    one = part.withColumn("deal", F.expr(f"cast(pmod(xxhash64(p_partkey), {deals}) as int)")).repartition(tasks, "g", "deal")
    pairs = runs.join(one.hint("shuffle_hash"), ["g", "deal"]).select("p_partkey", "p_retailprice", "p_size", F.explode("run").alias("y"))
    beats = dominates_array(F.array("p_retailprice", F.col("p_size").cast("double")), F.array("y.p_retailprice", F.col("y.p_size").cast("double")), ["min", "max"])
    return pairs.select(F.col("p_partkey").alias("a"), F.col("y.p_partkey").alias("b"), beats.alias("beats"))


add("dominates_array", _array_dominance,
    """SELECT x.p_partkey AS a, y.p_partkey AS b, (x.p_retailprice <= y.p_retailprice AND x.p_size >= y.p_size AND (x.p_retailprice < y.p_retailprice OR x.p_size > y.p_size)) AS beats
FROM part x JOIN part y ON x.p_partkey % 100 = y.p_partkey % 100""")  # fmt: skip

# --- groups, levels, copies, ordinals, SQL ---------------------------------------------------------

add("groups_by_flag", lambda spark, sf: batch.frontier_by(load(spark, sf, "lineitem").selectExpr("l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice", "l_quantity", "l_returnflag"), prefer(min=["l_extendedprice"], max=["l_quantity"]), ["l_returnflag"]),
    frontier_oracle("SELECT l_orderkey, l_linenumber, l_partkey, l_extendedprice, l_quantity, l_returnflag FROM lineitem", (W.PRICE, W.QUANTITY), ("l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice", "l_quantity", "l_returnflag"), ("l_returnflag",), strong=0))
_PARTS = "SELECT p_partkey, p_retailprice, p_size, p_brand FROM part"
_PART_DIMS = (("p_retailprice", "min"), ("p_size", "max"))
add("levels_by_brand", lambda spark, sf: batch.frontier_levels(load(spark, sf, "part").selectExpr("p_partkey", "p_retailprice", "p_size", "p_brand"), prefer(order=_PART_DIMS), ["p_brand"]),
    "SELECT p_partkey, p_retailprice, p_size, p_brand, 1 AS level FROM (" + frontier_oracle(_PARTS, _PART_DIMS, ("p_partkey", "p_retailprice", "p_size", "p_brand"), ("p_brand",), strong=0) + ") UNION ALL SELECT p_partkey, p_retailprice, p_size, NULL, 0 FROM ("
    + frontier_oracle(_PARTS, _PART_DIMS, ("p_partkey", "p_retailprice", "p_size")) + ")")
add("predicate_part_brand", lambda spark, sf: frontier(load(spark, sf, "part").selectExpr("p_partkey", "p_retailprice", "p_size", "p_brand"), prefer(order=_PART_DIMS), where="p_brand LIKE '%1%'").select("p_partkey", "p_retailprice", "p_size"),
    frontier_oracle(_PARTS + " WHERE p_brand LIKE '%1%'", _PART_DIMS, ("p_partkey", "p_retailprice", "p_size")))
add("ordinal_orders", lambda spark, sf: frontier(load(spark, sf, "orders").withColumn("rank", ordinal("o_orderpriority", ["1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"])), prefer(min=["rank", "o_totalprice"])).select("o_orderkey", "o_totalprice"),
    frontier_oracle("SELECT o_orderkey, o_totalprice, CASE o_orderpriority WHEN '1-URGENT' THEN 1 WHEN '2-HIGH' THEN 2 WHEN '3-MEDIUM' THEN 3 WHEN '4-NOT SPECIFIED' THEN 4 WHEN '5-LOW' THEN 5 END AS r FROM orders", (("r", "min"), ("o_totalprice", "min")), ("o_orderkey", "o_totalprice")))


def sql_clause(spark: SparkSession, sf_dir: str) -> DataFrame:
    load(spark, sf_dir, "customer").createOrReplaceTempView("frontier_customers")
    return frontier_sql(spark, "SELECT c_custkey, c_acctbal, c_nationkey FROM frontier_customers PREFER c_acctbal MAX, abs(c_nationkey - 10) MIN")


add("sql_clause", sql_clause, frontier_oracle("SELECT c_custkey, c_acctbal, c_nationkey FROM customer", (("c_acctbal", "max"), ("abs(c_nationkey - 10)", "min")), ("c_custkey", "c_acctbal", "c_nationkey")))
add("copies_collapsed", lambda spark, sf: OnlineFrontier(WORKLOADS["w06_small_domains"].rows(spark, sf), WORKLOADS["w06_small_domains"].spec(), copies="collapse").run().select("l_quantity", "l_discount", "l_tax"),
    "SELECT DISTINCT * FROM (" + frontier_oracle(WORKLOADS["w06_small_domains"].source, WORKLOADS["w06_small_domains"].dims, ("l_quantity", "l_discount", "l_tax")) + ")")
add("stable_ids", lambda spark, sf: with_pid(load(spark, sf, "supplier").unionByName(load(spark, sf, "supplier"))).groupBy("s_suppkey").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("_pid").alias("ids"), F.countDistinct(F.substring_index("_pid", "-", 1)).alias("contents")),
    "SELECT s_suppkey, count(*) AS n, count(*) AS ids, count(DISTINCT s) AS contents FROM (SELECT s_suppkey, s FROM supplier s UNION ALL SELECT s_suppkey, s FROM supplier s) GROUP BY 1")
add("union_of_frontiers", lambda spark, sf: batch.frontier_union([frontier(load(spark, sf, "part").where(f"p_partkey % 3 = {i}"), prefer(order=_PART_DIMS)) for i in range(3)], prefer(order=_PART_DIMS)).select("p_partkey", "p_retailprice", "p_size"), oracle_of("w01_hotels"))

# --- related problems, moving user, outline ----------------------------------------------------------


def _positions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dims_of_array(load(spark, sf_dir, "embeddings"), "embedding", 4).select("vec_id", "c0", "c1", "c2", "c3")


_EMBED = "SELECT vec_id, embedding[1]::DOUBLE AS c0, embedding[2]::DOUBLE AS c1, embedding[3]::DOUBLE AS c2, embedding[4]::DOUBLE AS c3 FROM embeddings"
for _i, (_x, _y) in enumerate(((0.0, 0.0), (0.5, -0.25), (-1.0, 1.0))):
    add(f"w10_moving_user_{_i}", lambda spark, sf, at=(_x, _y): near_user(_positions(spark, sf), at, "c0", "c1", [("c2", "min"), ("c3", "max")]).select("vec_id"),
        frontier_oracle(f"SELECT *, sqrt((c0 - ({_x})) * (c0 - ({_x})) + (c1 - ({_y})) * (c1 - ({_y}))) AS far FROM ({_EMBED})", (("far", "min"), ("c2", "min"), ("c3", "max")), ("vec_id",)))
add("w09_outline", lambda spark, sf: outline_2d(_positions(spark, sf), "c0", "c1").select("vec_id"), " UNION ".join("(" + frontier_oracle(_EMBED, (("c0", a), ("c1", b)), ("vec_id",)) + ")" for a in ("min", "max") for b in ("min", "max")))
#: A corner of the hull ends an edge that leaves no point on its right and none beyond its ends on its line.
_HULL = f"""
WITH p AS MATERIALIZED (SELECT DISTINCT c0 AS x, c1 AS y FROM ({_EMBED})),
e AS (SELECT a.x AS x, a.y AS y FROM p a JOIN p b ON (a.x, a.y) <> (b.x, b.y)
  WHERE NOT EXISTS (SELECT 1 FROM p c WHERE (b.x - a.x) * (c.y - a.y) - (b.y - a.y) * (c.x - a.x) < 0
    OR ((b.x - a.x) * (c.y - a.y) - (b.y - a.y) * (c.x - a.x) = 0 AND (c.x - a.x) * (b.x - a.x) + (c.y - a.y) * (b.y - a.y) < 0)))
SELECT DISTINCT x, y FROM e"""
add("convex_hull", lambda spark, sf: convex_hull_2d(_positions(spark, sf), "c0", "c1").select("x", "y"), _HULL)
add("distance_dimension", lambda spark, sf: _positions(spark, sf).select("vec_id", F.round(distance_to((0.0, 0.0), "c0", "c1"), 9).alias("far")), f"SELECT vec_id, round(sqrt(abs(c0) * abs(c0) + abs(c1) * abs(c1)), 9) AS far FROM ({_EMBED})")
add("click_weights", lambda spark, sf: click_weights(load(spark, sf, "part").select("p_partkey", "p_retailprice", "p_size"), prefer(order=_PART_DIMS)).select("p_partkey", "w0", "w1"), """
WITH m AS (SELECT min(p_retailprice) AS a0, max(p_retailprice) AS b0, max(p_size) AS a1, min(p_size) AS b1 FROM part),
c AS (SELECT p_partkey, greatest(abs(p_retailprice - a0), 0.001::DOUBLE * (b0 - a0)) AS x, greatest((a1 - p_size)::DOUBLE, 0.001::DOUBLE * (a1 - b1)) AS y FROM part, m)
SELECT p_partkey, greatest(x, y) / x AS w0, greatest(x, y) / y AS w1 FROM c""")


def asof_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For every even event the time of its user's latest odd event."""
    rows = load(spark, sf_dir, "events").selectExpr("event_id", "user_id", "cast(ts AS timestamp) AS ts")
    found = asof_join(rows.where("event_id % 2 = 0"), rows.where("event_id % 2 = 1").withColumn("at", F.unix_micros("ts")), ["user_id"], "ts", ["at"])
    return found.select("event_id", F.col("asof.at").alias("at_us"))


add("asof_events", asof_events, """
SELECT l.event_id, epoch_us(r.ts) AS at_us FROM (SELECT * FROM events WHERE event_id % 2 = 0) l
ASOF LEFT JOIN (SELECT DISTINCT user_id, ts FROM events WHERE event_id % 2 = 1) r ON l.user_id = r.user_id AND l.ts >= r.ts
""")
add("frontier_aggregate", lambda spark, sf: load(spark, sf, "part").groupBy("p_brand").agg(frontier_agg(["min", "max"])(F.array("p_retailprice", F.col("p_size").cast("double"))).alias("points"))
    .select("p_brand", F.explode("points").alias("p")).select("p_brand", F.col("p")[0].alias("price"), F.col("p")[1].alias("size")),
    "SELECT DISTINCT p_brand, p_retailprice AS price, p_size::DOUBLE AS size FROM (" + frontier_oracle(_PARTS, _PART_DIMS, ("p_brand", "p_retailprice", "p_size"), ("p_brand",), strong=0) + ")")

# --- windows, subsets, measures ------------------------------------------------------------------------


def window_frontier_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "events").selectExpr("event_id", "cast(ts AS timestamp) AS ts", "value", "cast(get_json_object(props, '$.k') AS int) AS k")
    found = windowed_frontier(rows, prefer(order=[("value", "max"), ("k", "min")]), "ts", "1 day")
    return found.select(F.unix_micros("start").alias("start_us"), F.element_at("point", 1).alias("value"), F.element_at("point", 2).alias("k"))


_DAYS = "SELECT DISTINCT epoch_us(ts) - epoch_us(ts) % 86400000000 AS start_us, value::DOUBLE AS value, (props->>'$.k')::DOUBLE AS k FROM events"
add("window_frontier_events", window_frontier_events, frontier_oracle(_DAYS, (("value", "max"), ("k", "min")), ("start_us", "value", "k"), ("start_us",), strong=0))


def window_frontier_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "events").selectExpr("cast(ts AS timestamp) AS ts", "value", "cast(get_json_object(props, '$.k') AS int) AS k")
    found = windowed_frontier(rows, prefer(order=[("value", "max"), ("k", "min")]), "ts", "1 day", "6 hours")
    return found.select(F.unix_micros("start").alias("start_us"), F.element_at("point", 1).alias("value"), F.element_at("point", 2).alias("k"))


_SLIDES = "SELECT DISTINCT epoch_us(ts) - epoch_us(ts) % 21600000000 - s * 21600000000 AS start_us, value::DOUBLE AS value, (props->>'$.k')::DOUBLE AS k FROM events, range(4) t(s)"
add("window_frontier_sliding", window_frontier_sliding, frontier_oracle(_SLIDES, (("value", "max"), ("k", "min")), ("start_us", "value", "k"), ("start_us",), strong=0))
def session_frontier_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "events").selectExpr("user_id", "cast(ts AS timestamp) AS ts", "value", "cast(get_json_object(props, '$.k') AS int) AS k")
    found = session_frontier(rows, prefer(order=[("value", "max"), ("k", "min")]), "ts", "30 minutes", ["user_id"])
    return found.select("user_id", F.unix_micros("start").alias("start_us"), F.element_at("point", 1).alias("value"), F.element_at("point", 2).alias("k"))


#: Sessions are runs of a user's events with pauses below half an hour.
_SESSIONS = """SELECT DISTINCT user_id, min(us) OVER (PARTITION BY user_id, s) AS start_us, value::DOUBLE AS value, k FROM (
  SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY us RANGE UNBOUNDED PRECEDING) AS s FROM (
    SELECT user_id, epoch_us(ts) AS us, value, (props->>'$.k')::DOUBLE AS k, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 1800000000 THEN 0 ELSE 1 END AS fresh FROM events))"""
add("session_frontier_events", session_frontier_events, frontier_oracle(_SESSIONS, (("value", "max"), ("k", "min")), ("user_id", "start_us", "value", "k"), ("user_id", "start_us"), strong=0))
for _n, _dims in (("price_discount", (W.PRICE, W.DISCOUNT)), ("quantity_discount_tax", (W.QUANTITY, W.DISCOUNT, W.TAX)), ("price_tax", (W.PRICE, W.TAX)), ("quantity", (W.QUANTITY,)), ("price_quantity_tax", (W.PRICE, W.QUANTITY, W.TAX))):
    add(f"subset_{_n}", lambda spark, sf, dims=_dims: batch.frontier_two_phase(WORKLOADS["w04c_lines_4d"].rows(spark, sf), prefer(order=dims)).select(*W.LINE_OUT), frontier_oracle(WORKLOADS["w04c_lines_4d"].source, _dims, W.LINE_OUT))


def size_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Frontier sizes of the three distributions in two and three dimensions."""
    rows = [(kind, d, over(f"w03_{kind}_{d}d", batch.frontier_two_phase)(spark, sf_dir).count()) for kind in ("anti", "corr", "indep") for d in (2, 3)]
    return spark.createDataFrame(rows, "kind string, d int, size long")


add("frontier_size_grid", size_grid, " UNION ALL ".join(f"(SELECT '{k}' AS kind, {d}::INT AS d, count(*)::BIGINT AS size FROM ({oracle_of(f'w03_{k}_{d}d')}))" for k in ("anti", "corr", "indep") for d in (2, 3)))
add("measures_grid", lambda spark, sf: W.run_grid(spark, sf))
add("measures_interaction", lambda spark, sf: W.run_interaction(spark, sf))
add("measures_variants", lambda spark, sf: W.run_variants(spark, sf, workload="w03_anti_5d"))
add("measures_first_ten", W.run_first_ten)
add("measures_growth", lambda spark, sf: W.run_growth(spark, sf))
add("interaction_rows_before", lambda spark, sf: W.run_rows_before(spark, sf), W.rows_before_sql())
_FIVE = WORKLOADS["w04b_lines_5d"]
_SUBSETS = [which for r in range(1, 6) for which in itertools.combinations(range(5), r)]
add("measures_subsets", lambda spark, sf: W.run_subsets(spark, sf), " UNION ALL ".join(
    f"(SELECT '{'+'.join(_FIVE.dims[i][0] for i in which)}' AS dims, {len(which)}::INT AS d, count(*)::BIGINT AS size, 31::INT AS indexes_of_lists FROM ({frontier_oracle(_FIVE.source, tuple(_FIVE.dims[i] for i in which), _FIVE.out)}))" for which in _SUBSETS))


def measures_errors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Wrong and lost rows of approximate bit slices under both rules."""
    from frontier.plans.measures import errors_vs_exact

    df, spec = WORKLOADS["w03_anti_2d"](spark, sf_dir)
    exact = materialize(batch.frontier_two_phase(df, spec), "exact")
    rows = [(rule, m, float(v)) for rule in ("as_stated", "certain") for m, v in errors_vs_exact(batch.frontier_bitslice_approx(df, spec, rule=rule), exact).items()]
    return spark.createDataFrame(rows, "rule string, metric string, value double")


def _errors_sql(rule: str) -> str:
    found, exact = _approx_oracle("w03_anti_2d", rule), oracle_of("w03_anti_2d")
    return f"""SELECT '{rule}' AS rule, unnest(['false_positives', 'false_negatives', 'precision', 'recall']) AS metric,
  unnest([fp::DOUBLE, fn::DOUBLE, (n - fp)::DOUBLE / greatest(1, n), (n - fp)::DOUBLE / greatest(1, n - fp + fn)]) AS value FROM (
  SELECT (SELECT count(*) FROM ({found})) AS n, (SELECT count(*) FROM (SELECT id FROM ({found}) EXCEPT SELECT id FROM ({exact}))) AS fp,
    (SELECT count(*) FROM (SELECT id FROM ({exact}) EXCEPT SELECT id FROM ({found}))) AS fn)"""


add("measures_errors", measures_errors, _errors_sql("as_stated") + " UNION ALL " + _errors_sql("certain"))

# --- the index: results through the layout, the moving user over it -------------------------------


def online_through_layout(workload: str, bits: int = 3) -> Query:
    """Nearest-first with every search answered from the clustered layout."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        df, spec = WORKLOADS[workload](spark, sf_dir)
        layout = build_layout(df, spec, shared_path(spark, "layout"), bits=bits)
        return frontier(layout.table(), layout.spec, method="nearest_first", layout=layout).select(*WORKLOADS[workload].out)

    return run


for _w, _bits in (("w01b_hotels_large", 6), ("w02_restaurants", 4), ("w03_anti_2d", 6), ("w04c_lines_4d", 3)):
    add(f"online_layout_{_w}", online_through_layout(_w, _bits), oracle_of(_w))


def moving_user_layout(spark: SparkSession, sf_dir: str, at: tuple[float, float] = (0.5, -0.25)) -> DataFrame:
    """One layout, any position: cells are judged by bounds of the distance."""
    spec = prefer(order=[("c0", "min"), ("c1", "min"), ("c2", "min"), ("c3", "max")])
    return build_layout(_positions(spark, sf_dir), spec, shared_path(spark, "layout"), bits=2).near_user(at).select("vec_id")


add("moving_user_layout", moving_user_layout, SQL["w10_moving_user_1"])
