"""Derived points: correlated, anti-correlated and independent coordinates from integer ids.

Pure integer arithmetic ending in one division, so Spark and any SQL engine give the same
doubles. Ids may go up to 10^12.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

PRIME = 2147483647


def _unit(id_: str, k: int) -> tuple[list[str], str]:
    """Four steps of integer mixing for stream k, and the name of the result."""
    a = f"(({id_} * {48271 + 2 * k} + {(k + 1) * 1013904223}) % {PRIME})"
    return [a, f"((_a{k} * _a{k} + {12345 + k}) % {PRIME})", f"((_b{k} * 69621 + {k}) % {PRIME})", f"((_c{k} * _c{k} + 777) % {PRIME})", f"(((_e{k} * 48271) % {PRIME}) / 2147483647e0)"], f"_u{k}"


def derived_sql(kind: str, d: int, source: str, id_: str) -> str:
    """SELECT of (id, x0 .. x(d-1)) over the ids of `source`, valid in Spark and DuckDB."""
    streams = list(range(d)) + ([] if kind == "indep" else list(range(100, 112)))
    inner = f"SELECT cast({id_} AS BIGINT) AS id FROM {source}"
    for step, letter in enumerate("abceu"):
        columns = ", ".join(f"{_unit('id', k)[0][step]} AS _{letter}{k}" for k in streams)
        inner = f"SELECT *, {columns} FROM ({inner}) t{step}"
    if kind == "indep":
        xs = [f"_u{k}" for k in range(d)]
    else:
        v = "((" + " + ".join(f"_u{k}" for k in range(100, 112)) + ") / 12e0)"
        m = "((" + " + ".join(f"_u{k}" for k in range(d)) + f") / {d}e0)"
        xs = [f"{v} + 0.05e0 * (_u{k} - 0.5e0)" if kind == "corr" else f"0.5e0 + 0.4e0 * ({v} - 0.5e0) + (_u{k} - {m})" for k in range(d)]
    return "SELECT id, " + ", ".join(f"{x} AS x{k}" for k, x in enumerate(xs)) + f" FROM ({inner}) t9"


def derived_points(ids: DataFrame, id_: str, d: int, kind: str) -> DataFrame:
    """(id, x0 .. x(d-1)) from an integer column of `ids`."""
    if kind not in ("corr", "anti", "indep"):
        raise ValueError(kind)
    spark: SparkSession = ids.sparkSession
    return spark.sql(derived_sql(kind, d, "{ids}", id_), ids=ids)


def coded(points: DataFrame, d: int, bins: int = 101) -> DataFrame:
    """Coordinates scaled by their bounds and floored to 0 .. bins-1: many copies, small domains."""
    row = points.agg(*(F.min(f"x{k}").alias(f"a{k}") for k in range(d)), *(F.max(f"x{k}").alias(f"b{k}") for k in range(d))).first()
    code = lambda k: F.least(F.lit(bins - 1), F.floor((F.col(f"x{k}") - row[f"a{k}"]) / ((row[f"b{k}"] - row[f"a{k}"]) or 1.0) * (bins - 1))).cast("int")
    return points.select("id", *(code(k).alias(f"x{k}") for k in range(d)))
