"""Frontier queries in SQL: a PREFER clause and a table function."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from frontier.functions.kernels import local_frontier, ship
from frontier.functions.prefs import prefer
from frontier.plans.planner import frontier

ship(__name__)

CLAUSE = re.compile(r"^(?P<query>.*)\bPREFER\s+(?P<dims>.+?)(?:\s+DIFF\s+(?P<diff>[^;]+?))?\s*;?\s*$", re.S | re.I)


def parse_dims(text: str) -> list[tuple[str, str]]:
    """`price MIN, abs(size - 3) MAX` -> pairs of expression and goal; the goal may be left out (MIN)."""
    parts, depth, start = [], 0, 0
    for i, c in enumerate(text + ","):
        depth += (c == "(") - (c == ")")
        if c == "," and depth == 0:
            parts.append(text[start:i].strip())
            start = i + 1
    out = []
    for p in parts:
        m = re.match(r"^(.*?)\s+(MIN|MAX)$", p, re.S | re.I)
        out.append((m[1], m[2].lower()) if m else (p, "min"))
    return out


def frontier_sql(spark: SparkSession, text: str, method: str = "auto") -> DataFrame:
    """Run `SELECT ... PREFER a MIN, b MAX [DIFF c, d]`: the frontier of what the query before PREFER returns."""
    m = CLAUSE.match(text)
    if not m:
        return spark.sql(text)
    df = spark.sql(m["query"])
    dims = parse_dims(m["dims"])
    extra = {f"_prefer{i}": e for i, (e, _) in enumerate(dims)}
    wide = df.selectExpr("*", *(f"{e} AS {n}" for n, e in extra.items()))
    spec = prefer(order=[(n, g) for n, (_, g) in zip(extra, dims)], diff=[c.strip() for c in m["diff"].split(",")] if m["diff"] else ())
    return frontier(wide, spec, "grouped" if spec.diff else method).select(*df.columns)


class FrontierFunction:
    """Table function: frontier of the numeric columns named in the preference text, per partition of the TABLE argument.

    Holds the frontier so far, compacted as it grows.
    """

    def __init__(self):
        self.rows, self.dims = [], None

    def eval(self, row, preferences: str):
        if self.dims is None:
            self.dims = parse_dims(preferences)
        values = [row[c] for c, _ in self.dims]
        if all(v is not None for v in values):
            self.rows.append(tuple(-float(v) if g == "max" else float(v) for v, (_, g) in zip(values, self.dims)))
        if len(self.rows) >= 20_000:
            self._compact()

    def _compact(self):
        import numpy as np

        self.rows = [tuple(r) for r in local_frontier(np.array(self.rows)).tolist()]

    def terminate(self):
        if self.rows:
            self._compact()
            for r in sorted(self.rows):
                yield ([-v + 0.0 if g == "max" else v for v, (_, g) in zip(r, self.dims)],)


def register(spark: SparkSession, name: str = "frontier") -> None:
    """`SELECT * FROM frontier(TABLE(t), 'price MIN, size MAX')` -> one row `point` per frontier point."""
    from pyspark.sql.functions import udtf

    spark.udtf.register(name, udtf(FrontierFunction, returnType="point: array<double>"))
