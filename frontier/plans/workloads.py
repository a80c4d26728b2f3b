"""The experiment workloads over the given tables, each with its table, preferences and SQL."""

from __future__ import annotations

import itertools
import time
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from frontier.functions.prefs import PreferenceSpec, prefer
from frontier.operators import batch
from frontier.operators.batch import BitSlices, MinLists, index_count
from frontier.operators.nearest import make_searcher
from frontier.operators.points import dims_of_array, materialize
from frontier.operators.session import OnlineFrontier
from frontier.plans.measures import Recorder, balanced_point, coverage, rows_before, scale_ratio
from frontier.sources.derived import coded, derived_points, derived_sql
from frontier.sources.tables import load


@dataclass(frozen=True)
class Workload:
    """`rows` makes the table (columns `out` and the dimensions), `source` is the same table in SQL."""

    rows: Callable[[SparkSession, str], DataFrame]
    dims: tuple[tuple[str, str], ...]
    out: tuple[str, ...]
    source: str
    diff: tuple[str, ...] = ()

    def spec(self) -> PreferenceSpec:
        return prefer(order=self.dims, diff=self.diff)

    def __call__(self, spark: SparkSession, sf_dir: str) -> tuple[DataFrame, PreferenceSpec]:
        return self.rows(spark, sf_dir), self.spec()


def frontier_oracle(source: str, dims, out, diff=(), strong: int = 200) -> str:
    """DuckDB SQL of a frontier: strong rows drop most others, survivors are compared with each other.

    Exact, since dominance is transitive and a frontier row is dominated by none.
    """
    keys = [f"({'-' if g == 'max' else ''}({c})::DOUBLE)" for c, g in dims]
    d = len(keys)
    same = "".join(f" AND b.{c} IS NOT DISTINCT FROM a.{c}" for c in diff)
    beaten = " AND ".join(f"b.k{i} <= a.k{i}" for i in range(d)) + " AND (" + " OR ".join(f"b.k{i} < a.k{i}" for i in range(d)) + ")" + same
    total = " + ".join(f"(k{i} - (SELECT min(k{i}) FROM p)) / greatest((SELECT max(k{i}) - min(k{i}) FROM p), 1e-300)" for i in range(d))
    columns = ", ".join(out)
    return f"""
WITH p0 AS ({source}),
p AS MATERIALIZED (SELECT *, {", ".join(f"{k} AS k{i}" for i, k in enumerate(keys))} FROM p0 WHERE {" AND ".join(f"({c}) IS NOT NULL" for c, _ in dims)}),
s AS MATERIALIZED (SELECT * FROM p ORDER BY {total} LIMIT {strong}),
c AS MATERIALIZED (SELECT * FROM p a WHERE NOT EXISTS (SELECT 1 FROM s b WHERE {beaten}))
SELECT {columns} FROM c a WHERE NOT EXISTS (SELECT 1 FROM c b WHERE {beaten})
"""


def _plain(name: str, columns: str, dims, out, where: str | None = None) -> Workload:
    """A workload over one given table; `columns` is select-list text valid in Spark and DuckDB."""

    def rows(spark, sf_dir):
        df = load(spark, sf_dir, name)
        return (df.where(where) if where else df).selectExpr(*_split(columns))

    return Workload(rows, tuple(dims), tuple(out), f"SELECT {columns} FROM {name}" + (f" WHERE {where}" if where else ""))


def _split(columns: str) -> list[str]:
    parts, depth, start = [], 0, 0
    for i, c in enumerate(columns + ","):
        depth += (c in "([") - (c in ")]")
        if c == "," and depth == 0:
            parts.append(columns[start:i])
            start = i + 1
    return parts


def derived(kind: str, d: int, ids: str = "events", id_: str = "event_id") -> Workload:
    dims = tuple((f"x{k}", "min") for k in range(d))
    return Workload(lambda spark, sf: materialize(derived_points(load(spark, sf, ids), id_, d, kind), "derived"), dims, ("id", *(f"x{k}" for k in range(d))), derived_sql(kind, d, ids, id_))


def derived_many(kind: str, d: int, rows: int) -> Workload:
    """Points of the ids 0 .. rows-1, at any size whatever the given tables hold."""
    base = derived(kind, d)
    made = lambda spark, sf: materialize(derived_points(spark.range(rows).withColumnRenamed("id", "event_id"), "event_id", d, kind), "derived")
    return Workload(made, base.dims, base.out, derived_sql(kind, d, f"(SELECT range AS event_id FROM range({rows})) ids", "event_id"))


def padded(kind: str, d: int) -> Workload:
    """Points with a filler string, 100 bytes a row."""
    base, filler = derived(kind, d), f"repeat('x', {100 - 8 * d})"
    return Workload(lambda spark, sf: base.rows(spark, sf).selectExpr("*", f"{filler} AS filler"), base.dims, (*base.out, "filler"), f"SELECT *, {filler} AS filler FROM ({base.source})")


def derived_coded(kind: str, d: int) -> Workload:
    base = derived(kind, d)
    scaled = ", ".join(f"least(100, floor((x{k} - min(x{k}) OVER ()) / (max(x{k}) OVER () - min(x{k}) OVER ()) * 100))::INT AS x{k}" for k in range(d))
    return Workload(lambda spark, sf: materialize(coded(base.rows(spark, sf), d), "coded"), base.dims, base.out, f"SELECT id, {scaled} FROM ({base.source})")


def _embeddings(d: int, extra: str = "") -> Workload:
    names = [f"c{i}" for i in range(d)]
    return Workload(
        lambda spark, sf: dims_of_array(load(spark, sf, "embeddings"), "embedding", d).select("vec_id", *names), tuple((n, "min") for n in names), ("vec_id", *names),
        "SELECT vec_id, " + ", ".join(f"embedding[{i + 1}]::DOUBLE AS c{i}" for i in range(d)) + " FROM embeddings",
    )


LINE = "l_orderkey, l_linenumber, l_partkey, l_extendedprice, l_quantity, l_discount, l_tax"
LINE_OUT = ("l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice", "l_quantity", "l_discount", "l_tax")
PRICE, QUANTITY, DISCOUNT, TAX = ("l_extendedprice", "min"), ("l_quantity", "max"), ("l_discount", "max"), ("l_tax", "min")


def _sql_pair(spark_sql: str, dims, out, duck_sql: str | None = None, tables: tuple[str, ...] = ()) -> Workload:
    """A workload whose table is made by SQL over given tables."""

    def rows(spark, sf_dir):
        return spark.sql(spark_sql.format(**{t: "{" + t + "}" for t in tables}), **{t: load(spark, sf_dir, t) for t in tables})

    return Workload(rows, tuple(dims), tuple(out), (duck_sql or spark_sql).format(**{t: t for t in tables}))


CUSTOMERS = """
SELECT b.c_custkey AS c_custkey, b.spent AS spent, coalesce(r.complaints, 0) AS complaints FROM
 (SELECT c.c_custkey, cast(sum(cast(o.o_totalprice AS decimal(18, 2))) AS double) AS spent FROM {customer} c JOIN {orders} o ON o.o_custkey = c.c_custkey GROUP BY c.c_custkey) b
 LEFT JOIN (SELECT o.o_custkey, count(*) AS complaints FROM {orders} o JOIN {lineitem} l ON l.l_orderkey = o.o_orderkey WHERE l.l_returnflag = 'R' GROUP BY o.o_custkey) r ON r.o_custkey = b.c_custkey
"""
SITES = "SELECT s.s_suppkey AS s_suppkey, s.s_acctbal AS s_acctbal, abs(n.n_regionkey - 2) AS away FROM {supplier} s JOIN {nation} n ON s.s_nationkey = n.n_nationkey"
BUYERS = """
SELECT user_id, cast(sum(CASE WHEN event_type = 'purchase' THEN cast(value AS decimal(18, 2)) ELSE 0 END) AS double) AS spent, sum(CASE WHEN event_type = 'error' THEN 1 ELSE 0 END) AS errors
FROM {events} GROUP BY user_id
"""
TALKS = "SELECT conv_id, count(*) AS turns, sum(length(coalesce(text, ''))) AS chars FROM {conversations} GROUP BY conv_id"

WORKLOADS: dict[str, Workload] = {
    "w01_hotels": _plain("part", "p_partkey, p_retailprice, p_size", [("p_retailprice", "min"), ("p_size", "max")], ["p_partkey", "p_retailprice", "p_size"]),
    "w01m_small_hotels": _plain("part", "p_partkey, p_retailprice, p_size", [("p_retailprice", "min"), ("p_size", "min")], ["p_partkey", "p_retailprice", "p_size"]),
    "w01b_hotels_large": _plain("lineitem", LINE, [PRICE, QUANTITY], LINE_OUT),
    "w01c_recent_cheap": Workload(
        lambda spark, sf: load(spark, sf, "orders").selectExpr("o_orderkey", "o_totalprice", "unix_micros(cast(o_orderdate AS timestamp)) AS day"), (("o_totalprice", "min"), ("day", "max")), ("o_orderkey", "o_totalprice"),
        "SELECT o_orderkey, o_totalprice, epoch_us(o_orderdate) AS day FROM orders",
    ),
    "w01d_cheap_few": _plain("lineitem", LINE, [PRICE, ("l_quantity", "min")], LINE_OUT),
    "w01e_dear_few": _plain("lineitem", LINE, [("l_extendedprice", "max"), ("l_quantity", "min")], LINE_OUT),
    "w01f_cheap_discount": _plain("lineitem", LINE, [PRICE, DISCOUNT], LINE_OUT),
    "w02_restaurants": _plain("lineitem", LINE, [PRICE, QUANTITY, DISCOUNT], LINE_OUT),
    **{f"w03_{kind}_{d}d": derived(kind, d) for kind in ("anti", "corr", "indep") for d in (2, 3, 5)},
    **{f"w03_{kind}_10d": derived(kind, 10) for kind in ("corr", "indep")},
    **{f"w03_{kind}_2d_1m": derived_many(kind, 2, 1_000_000) for kind in ("anti", "corr", "indep")},
    **{f"w03_{kind}_2d_orders": derived(kind, 2, "orders", "o_orderkey") for kind in ("anti", "corr", "indep")},
    "w03_padded_anti_2d": padded("anti", 2),
    **{f"w03b_coded_{kind}_{d}d": derived_coded(kind, d) for kind in ("anti", "corr", "indep") for d in (2, 3)},
    "w04b_lines_5d": Workload(
        lambda spark, sf: load(spark, sf, "lineitem").selectExpr(*_split(LINE), "unix_micros(cast(l_shipdate AS timestamp)) AS ship"), (PRICE, QUANTITY, DISCOUNT, TAX, ("ship", "max")), LINE_OUT,
        f"SELECT {LINE}, epoch_us(l_shipdate) AS ship FROM lineitem",
    ),
    "w04c_lines_4d": _plain("lineitem", LINE, [PRICE, QUANTITY, DISCOUNT, TAX], LINE_OUT),
    **{f"w05_embeddings_{d}d": _embeddings(d) for d in (2, 5, 10)},
    "w06_small_domains": _plain("lineitem", LINE, [QUANTITY, DISCOUNT, TAX], LINE_OUT),
    "w07_customers": _sql_pair(CUSTOMERS, [("spent", "max"), ("complaints", "min")], ["c_custkey", "spent", "complaints"], tables=("customer", "orders", "lineitem")),
    "w07b_buyers": _sql_pair(BUYERS, [("spent", "max"), ("errors", "min")], ["user_id", "spent"], tables=("events",)),
    "w08_sites": _sql_pair(SITES, [("s_acctbal", "max"), ("away", "min")], ["s_suppkey", "s_acctbal", "away"], tables=("supplier", "nation")),
    "w11_returned_lines": _plain("lineitem", LINE, [PRICE, QUANTITY], LINE_OUT, "l_returnflag = 'R'"),
    "w11b_urgent_orders": Workload(
        lambda spark, sf: load(spark, sf, "orders").where("o_orderpriority = '1-URGENT'").selectExpr("o_orderkey", "o_totalprice", "unix_micros(cast(o_orderdate AS timestamp)) AS day"), (("o_totalprice", "min"), ("day", "max")), ("o_orderkey", "o_totalprice"),
        "SELECT o_orderkey, o_totalprice, epoch_us(o_orderdate) AS day FROM orders WHERE o_orderpriority = '1-URGENT'",
    ),
    "w16_documents": _sql_pair("SELECT d.doc_id AS doc_id, d.n_chars AS n_chars, l.quality AS quality, l.toxic AS toxic FROM {documents} d JOIN {labels} l ON d.doc_id = l.doc_id", [("n_chars", "min"), ("quality", "max"), ("toxic", "min")], ["doc_id", "n_chars", "quality", "toxic"], tables=("documents", "labels")),
    "w16b_talks": _sql_pair(TALKS, [("turns", "max"), ("chars", "min")], ["conv_id", "turns"], tables=("conversations",)),
    "w16c_pages": _plain("pages", "page_id, length(html) AS chars, length(url) - length(replace(url, '/', '')) AS depth", [("chars", "min"), ("depth", "min")], ["page_id", "chars", "depth"]),
    "w17a_events": Workload(lambda spark, sf: load(spark, sf, "events").selectExpr("event_id", "value", "unix_micros(cast(ts AS timestamp)) AS moment"), (("value", "max"), ("moment", "max")), ("event_id", "value"), "SELECT event_id, value, epoch_us(ts) AS moment FROM events"),
    "w17b_events": Workload(
        lambda spark, sf: load(spark, sf, "events").selectExpr("event_id", "value", "cast(get_json_object(props, '$.k') AS int) AS k"), (("value", "max"), ("k", "min")), ("event_id", "value", "k"),
        "SELECT event_id, value, (props->>'$.k')::INT AS k FROM events",
    ),
    "w17c_events": Workload(
        lambda spark, sf: load(spark, sf, "events").selectExpr("event_id", "value", "unix_micros(cast(ts AS timestamp)) AS moment", "cast(get_json_object(props, '$.k') AS int) AS k"), (("value", "max"), ("moment", "min"), ("k", "min")), ("event_id", "value", "k"),
        "SELECT event_id, value, epoch_us(ts) AS moment, (props->>'$.k')::INT AS k FROM events",
    ),
    "w18_balances": _plain("customer", "c_custkey, c_acctbal, c_nationkey", [("c_acctbal", "max"), ("c_nationkey", "min")], ["c_custkey", "c_acctbal", "c_nationkey"]),
    "w18b_priorities": _plain("orders", "o_orderkey, o_totalprice, cast(substring(o_orderpriority, 1, 1) AS int) AS priority", [("priority", "min"), ("o_totalprice", "min")], ["o_orderkey", "o_totalprice", "priority"]),
}


# --- the experiments, as tables of measures --------------------------------------------------

Timed = tuple[str, str, int, int, int, float]
GRID = {
    "nearest_first": lambda df, spec: OnlineFrontier(df, spec).run(),
    "window_scan": batch.frontier_window_scan,
    "halving": batch.frontier_halving,
    "bitslice_approx": lambda df, spec: batch.frontier_bitslice_approx(df, spec, rule="as_stated"),
    "min_lists": batch.frontier_min_lists,
    "two_phase": batch.frontier_two_phase,
}


def run_grid(spark: SparkSession, sf_dir: str, methods=tuple(GRID), kinds=("anti", "corr", "indep"), dims=(2,), rows: int | None = None) -> DataFrame:
    """Full-run seconds and frontier sizes: every method on every distribution; `rows` ids, or those of events."""
    out = []
    for d, kind in itertools.product(dims, kinds):
        ids = spark.range(rows).withColumnRenamed("id", "event_id") if rows else load(spark, sf_dir, "events")
        df = materialize(derived_points(ids, "event_id", d, kind), "grid")
        n, spec = df.count(), prefer(min=[f"x{k}" for k in range(d)])
        for m in methods:
            begun = time.perf_counter()
            size = GRID[m](df, spec).count()
            out.append((m, kind, d, n, size, time.perf_counter() - begun))
    return spark.createDataFrame(out, "method string, kind string, d int, n long, size long, seconds double")


def run_growth(spark: SparkSession, sf_dir: str, methods=tuple(GRID), kinds=("anti", "corr", "indep"), small: int = 100_000, large: int = 1_000_000) -> DataFrame:
    """Full-run seconds of every method at two sizes, in two dimensions, and their ratio."""
    runs = {n: {(r.method, r.kind): r for r in run_grid(spark, sf_dir, methods, kinds, rows=n).collect()} for n in (small, large)}
    out = [(m, kind, a.size, runs[large][m, kind].size, a.seconds, runs[large][m, kind].seconds, scale_ratio(a.seconds, runs[large][m, kind].seconds)) for (m, kind), a in runs[small].items()]
    return spark.createDataFrame(out, "method string, kind string, small_size long, large_size long, small_seconds double, large_seconds double, ratio double")


def wanted_row(df: DataFrame, spec: PreferenceSpec) -> np.ndarray:
    """The row a user wants, chosen without a look at any method's output: the most balanced one of the whole frontier."""
    columns = [str(p.expr) for p in spec.dims]
    return balanced_point(batch.frontier_two_phase(df, spec).select(columns).toPandas().to_numpy(float))


def until_found(method, wanted: np.ndarray) -> int:
    """Go on with an ordered method until it shows the wanted row; how many rows came before it."""
    while not method.done and not (method.found == wanted).all(axis=1).any():
        method.next(1)
    return rows_before(method.found, wanted)


def run_interaction(spark: SparkSession, sf_dir: str, d: int = 5, k: int = 100, rows: int | None = None) -> DataFrame:
    """First k rows, seconds from a preference to the user's row and rows before it: nearest-first, ordered lists, bit slices.

    The user's row is the same for all three. rows_before counts from the first row on, rows_after_click what
    nearest-first shows between the click and the row. Only nearest-first can be told what is wanted; the
    others go on in their order.
    """
    ids = spark.range(rows).withColumnRenamed("id", "event_id") if rows else load(spark, sf_dir, "events")
    df = materialize(derived_points(ids, "event_id", d, "anti"), "interaction")
    spec = prefer(min=[f"x{i}" for i in range(d)])
    out = []
    wanted = wanted_row(df, spec)
    recorder = Recorder()
    session = OnlineFrontier(df, spec, recorder=recorder, batch=8)
    first = session.next(k)
    shown = len(session.emitted)
    begun = time.perf_counter()
    session.click(wanted.tolist(), weigh=True)
    came = bool((session.keys() == wanted).all(axis=1).any())
    while not came and len(session.work):
        came = bool((session.next(1) == wanted).all(axis=1).any())
    out += [("nearest_first", "seconds_to_first_k", recorder.seconds_to(min(k, len(first)))), ("nearest_first", "react_seconds", time.perf_counter() - begun)]
    before = rows_before(session.keys(), wanted)
    out += [("nearest_first", "rows_before", float(before)), ("nearest_first", "rows_after_click", float(max(0, before - shown)))]
    for name, make in (("min_lists", lambda: MinLists(df, spec, batch_rows=2000)), ("bitslice", lambda: BitSlices(df, spec, "id", batch_rows=2000))):
        begun = time.perf_counter()
        method = make()
        method.next(k)
        out.append((name, "seconds_to_first_k", time.perf_counter() - begun))
        begun = time.perf_counter()
        before = until_found(method, wanted)
        out += [(name, "react_seconds", time.perf_counter() - begun), (name, "rows_before", float(before))]
    return spark.createDataFrame(out, "method string, metric string, value double")


def run_rows_before(spark: SparkSession, sf_dir: str, workload: str = "w03_anti_5d") -> DataFrame:
    """Rows that the methods without steering show before the user's row: a count that depends on the data only."""
    df, spec = WORKLOADS[workload](spark, sf_dir)
    wanted = wanted_row(df, spec)
    out = [("min_lists", until_found(MinLists(df, spec, batch_rows=5000), wanted)), ("bitslice", until_found(BitSlices(df, spec, "id"), wanted))]
    return spark.createDataFrame(out, "method string, rows_before long")


def rows_before_sql(workload: str = "w03_anti_5d", bins: int = 101) -> str:
    """run_rows_before() in DuckDB SQL: frontier rows of a lower minimum, and rows of no certain dominator with a lower id."""
    w = WORKLOADS[workload]
    d = len(w.dims)
    xs = [f"x{i}" for i in range(d)]
    low = "least(" + ", ".join(f"({x} - a{i}) / (b{i} - a{i})" for i, x in enumerate(xs)) + ")"
    worst = "greatest(" + ", ".join(f"({x} - fa{i}) / (fb{i} - fa{i})" for i, x in enumerate(xs)) + ")"
    binned = ", ".join(f"least({bins - 1}, floor(({x} - a{i}) / (b{i} - a{i}) * {bins - 1}))::INT AS c{i}" for i, x in enumerate(xs))
    beaten = " AND ".join(f"o.c{i} < t.c{i}" for i in range(d))
    return f"""
WITH p AS MATERIALIZED ({w.source}),
m AS (SELECT {", ".join(f"min({x}) AS a{i}, max({x}) AS b{i}" for i, x in enumerate(xs))} FROM p),
f AS MATERIALIZED ({frontier_oracle(w.source, w.dims, w.out)}),
fm AS (SELECT {", ".join(f"min({x}) AS fa{i}, max({x}) AS fb{i}" for i, x in enumerate(xs))} FROM f),
u AS MATERIALIZED (SELECT f.*, {low} AS low FROM f, fm, m ORDER BY {worst} LIMIT 1),
t AS MATERIALIZED (SELECT p.id, {binned} FROM p, m),
k AS MATERIALIZED (SELECT t.id FROM t WHERE NOT EXISTS (SELECT 1 FROM t o WHERE {beaten}))
SELECT 'min_lists' AS method, count(*) AS rows_before FROM f, m, u WHERE ({low.replace("(x", "(f.x")}, {", ".join(f"f.{x}" for x in xs)}) < (u.low, {", ".join(f"u.{x}" for x in xs)})
UNION ALL SELECT 'bitslice', count(*) FROM k, u WHERE k.id < u.id
"""


VARIANTS = {"after": {"dups": "after"}, "split_all": {"dups": "split_all"}, "after_merge": {"dups": "after_merge"}, "mixed_share": {"dups": "mixed", "mix": ("share", 0.2)}, "mixed_size": {"dups": "mixed", "mix": ("size", 200)}, "mixed_count": {"dups": "mixed", "mix": ("count", 50)}}


def run_variants(spark: SparkSession, sf_dir: str, workload: str = "w04b_lines_5d", points: int = 300, variants=tuple(VARIANTS)) -> DataFrame:
    """Cost of the duplicate policies for the first `points` results: searches per hit, repeats, worklist, seconds.

    All variants search the same keys, which are read once; the seconds are those of the searches.
    """
    df, spec = WORKLOADS[workload](spark, sf_dir)
    df = materialize(df, "variants")
    out = []
    searcher = make_searcher(df, spec)
    for name in variants:
        searcher.searches = searcher.rows_read = searcher.jobs = 0
        session = OnlineFrontier(df, spec, batch=1, searcher=searcher, **VARIANTS[name])
        session.next(points)
        out += [(name, metric, float(v)) for metric, v in session.stats().items()]
    return spark.createDataFrame(out, "variant string, metric string, value double")


def run_first_ten(spark: SparkSession, sf_dir: str, k: int = 10) -> DataFrame:
    """How well the first k rows show the whole frontier: nearest-first against ordered lists, 2-d anti."""
    df, spec = WORKLOADS["w03_anti_2d"](spark, sf_dir)
    session = OnlineFrontier(df, spec, batch=1)
    first = session.next(k)[:k]
    session.next(10**9)
    full = session.keys()
    lists = MinLists(df, spec, batch_rows=200).next(k)[:k]
    out = [(m, metric, v) for m, rows in (("nearest_first", first), ("min_lists", lists)) for metric, v in coverage(np.asarray(rows), full).items()]
    return spark.createDataFrame(out, "method string, metric string, value double")


def run_subsets(spark: SparkSession, sf_dir: str, workload: str = "w04b_lines_5d") -> DataFrame:
    """Frontier sizes of every subset of the dimensions, all from one table; ordered lists would need 2^d - 1 indexes."""
    df, spec = WORKLOADS[workload](spark, sf_dir)
    strong = materialize(batch_candidates(df, spec), "subsets")
    out = []
    for r in range(1, spec.d + 1):
        for which in itertools.combinations(range(spec.d), r):
            out.append(("+".join(str(spec.dims[i].expr) for i in which), r, batch.frontier_two_phase(strong, spec.subset(which)).count(), index_count(spec.d)))
    return spark.createDataFrame(out, "dims string, d int, size long, indexes_of_lists int")


def batch_candidates(df: DataFrame, spec: PreferenceSpec) -> DataFrame:
    """The dimension columns only, for many small queries over the same table."""
    return df.select(*(p.column().alias(str(p.expr)) for p in spec.dims))


def nearest_sql(w: Workload, box: dict[int, float] | None = None) -> str:
    """DuckDB SQL of the point nearest to the best corner under the scaled sum, with ties by the keys; copies stay."""
    keys = [f"({'-' if g == 'max' else ''}({c})::DOUBLE)" for c, g in w.dims]
    d = len(keys)
    total = " + ".join(f"(k{i} - a{i}) / (b{i} - a{i})" for i in range(d))
    inside = " AND ".join(f"k{i} < {v!r}" for i, v in (box or {}).items()) or "true"
    order = ", ".join(f"k{i}" for i in range(d))
    return f"""
WITH p AS (SELECT *, {", ".join(f"{k} AS k{i}" for i, k in enumerate(keys))} FROM ({w.source})),
m AS (SELECT {", ".join(f"min(k{i}) AS a{i}, max(k{i}) AS b{i}" for i in range(d))} FROM p),
h AS (SELECT {order} FROM p, m WHERE {inside} ORDER BY {total}, {order} LIMIT 1)
SELECT {", ".join(w.out)} FROM p JOIN h USING ({order})
"""

