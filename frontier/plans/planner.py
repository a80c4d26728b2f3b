"""Which method to use: the front door of the package."""

from __future__ import annotations

import itertools
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.functions.prefs import PreferenceSpec, key_rows
from frontier.operators import batch
from frontier.operators.rounds import frontier_rounds
from frontier.operators.session import OnlineFrontier
from frontier.sources.layout import Layout


@dataclass(frozen=True)
class Choice:
    method: str
    reason: str


@dataclass(frozen=True)
class Facts:
    """What one pass over the key columns says of a table."""

    rows: int
    small_domains: bool
    correlated: bool


def facts(df: DataFrame, spec: PreferenceSpec, most: int = 128) -> Facts:
    """Row count, whether every dimension has at most `most` values (approximately), whether all pairs of dimensions correlate by 0.8."""
    keys = key_rows(df, spec)
    pairs = list(itertools.combinations(spec.keys, 2))
    row = keys.agg(F.count(F.lit(1)).alias("n"), *(F.approx_count_distinct(k).alias(k) for k in spec.keys), *(F.corr(a, b).alias(f"c{i}") for i, (a, b) in enumerate(pairs))).first()
    return Facts(row.n, all(row[k] <= most for k in spec.keys), bool(pairs) and all((row[f"c{i}"] or 0.0) >= 0.8 for i in range(len(pairs))))


def choose(spec: PreferenceSpec, limit: int | None = None, interactive: bool = False, indexed: bool = True, small_domains: bool = False, correlated: bool = False) -> Choice:
    """The rules, first match wins. `indexed`: searches are cheap, by a layout or keys that fit the driver."""
    d = spec.d
    if spec.diff:
        return Choice("grouped", "groups are independent")
    if not indexed and (interactive or limit):
        return Choice("two_phase", "a dimension without an index, or a frontier above a join: every search would be a scan")
    if d == 2 and not limit and not interactive:
        return Choice("sweep2d", "two dimensions in full: one ordered pass")
    if d < 4 and (limit or interactive):
        return Choice("nearest_first", "few dimensions: nearest-first wins in all respects")
    if limit or interactive:
        return Choice("nearest_first", "first results or interaction: split_all finds each point once")
    if small_domains:
        return Choice("bitslice", "small domains: bit slices over distinct codes")
    if correlated:
        return Choice("min_lists", "correlated and complete: ordered lists stop early")
    if d < 4 and indexed:
        return Choice("nearest_first", "few dimensions with an index: nearest-first wins in all respects")
    if d >= 4:
        return Choice("two_phase", "many dimensions in full: divide and conquer over partitions with a block scan in each, the cheapest of the batch methods measured")
    return Choice("two_phase", "full frontier without an index: batch reduction in each partition, then a merge")


def explain_frontier(df: DataFrame, spec: PreferenceSpec, **how) -> str:
    c = choose(spec, **how)
    return f"{c.method}: {c.reason}"


METHODS = {
    "antijoin": batch.frontier_antijoin,
    "two_phase": batch.frontier_two_phase,
    "window_scan": batch.frontier_window_scan,
    "presorted": batch.frontier_presorted,
    "halving": batch.frontier_halving,
    "bitslice": batch.frontier_bitslice,
    "bitslice_approx": batch.frontier_bitslice_approx,
    "min_lists": batch.frontier_min_lists,
    "sweep2d": batch.frontier_sweep2d,
    "partition_then_scan": batch.partition_then_scan,
    "rounds": frontier_rounds,
    "nearest_first": lambda df, spec, **how: OnlineFrontier(df, spec, **how).run(),
    "grouped": lambda df, spec, **how: batch.frontier_by(df, spec, **how),
}


#: Keys of so many doubles may be searched on the driver.
LOCAL_VALUES = 16_000_000


def plan(df: DataFrame, spec: PreferenceSpec, limit: int | None = None, interactive: bool = False, layout: Layout | None = None) -> Choice:
    """The choice for this table: facts are measured where a rule asks for them."""
    first = choose(spec, limit, interactive)
    if spec.diff or (spec.d == 2 and not limit and not interactive):
        return first
    if limit or interactive:
        rows = 0 if layout is not None else key_rows(df, spec).count()
        return choose(spec, limit, interactive, indexed=rows * spec.d <= LOCAL_VALUES)
    known = facts(df, spec)
    return choose(spec, indexed=layout is not None or known.rows * spec.d <= LOCAL_VALUES, small_domains=known.small_domains, correlated=known.correlated)


def frontier(df: DataFrame, spec: PreferenceSpec, method: str = "auto", limit: int | None = None, where: str | None = None, interactive: bool = False, layout: Layout | None = None, **how):
    """The frontier rows of `df`; with `limit` the rows of the first so many points; with `interactive` a session.

    `where` filters before the frontier is taken (a filter afterwards is another question). A `layout` of
    `df` serves as its index while nothing is filtered.
    """
    df = df.where(where) if where else df
    layout = layout if not where else None
    if interactive:
        return OnlineFrontier(df, spec, searcher=layout.searcher() if layout else None, **how)
    name = plan(df, spec, limit, layout=layout).method if method == "auto" else method
    if name == "nearest_first":
        session = OnlineFrontier(df, spec, searcher=layout.searcher() if layout else None, **how)
        if not limit:
            return session.run()
        session.next(limit)
        return session.rows()
    return METHODS[name](df, spec, **how)
