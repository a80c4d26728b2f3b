"""Rows as points: stable ids, copies, and dimensions out of arrays, JSON, ordinals and positions."""

from __future__ import annotations

import uuid
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from frontier.functions.prefs import PreferenceSpec, with_keys


def with_pid(df: DataFrame, key: Sequence[str] | None = None) -> DataFrame:
    """Adds `_pid`, stable under retries: a declared unique key, else a content hash plus a number among exact copies."""
    if key:
        return df.withColumn("_pid", F.to_json(F.struct(*key)))
    content = F.sha2(F.to_json(F.struct(*df.columns), {"ignoreNullFields": "false"}), 256)
    numbered = F.row_number().over(Window.partitionBy("_hash").orderBy(F.lit(1)))
    return df.withColumn("_hash", content).withColumn("_pid", F.concat_ws("-", "_hash", numbered)).drop("_hash")


def tie_group(df: DataFrame, spec: PreferenceSpec, keys: Sequence[float]) -> DataFrame:
    """All rows equal to the given keys on every dimension."""
    match = [F.col(k) == F.lit(float(v)) for k, v in zip(spec.keys, keys)]
    out = with_keys(df, spec)
    for m in match:
        out = out.where(m)
    return out.select(*df.columns)


def dims_of_array(df: DataFrame, column: str, n: int, prefix: str = "c") -> DataFrame:
    """Adds the first n elements of an array column as double columns c0 .. c(n-1)."""
    return df.withColumns({f"{prefix}{i}": F.get(column, F.lit(i)).cast("double") for i in range(n)})


def dim_of_json(column: str, path: str, kind: str = "double") -> Column:
    return F.get_json_object(column, path).cast(kind)


def ordinal(column: str, order: Sequence[str]) -> Column:
    """Place of a string in an explicit order; null for strings outside it."""
    return F.nullif(F.array_position(F.array(*map(F.lit, order)), F.col(column)), F.lit(0)).cast("int")


def distance_to(position: Sequence[float], x, y, metric: str = "euclid") -> Column:
    """Distance of (x, y) from a position that is a parameter, not part of the data."""
    dx, dy = (F.abs((F.col(c) if isinstance(c, str) else c) - F.lit(float(p))) for c, p in zip((x, y), position))
    return dx + dy if metric == "manhattan" else F.greatest(dx, dy) if metric == "max" else F.sqrt(dx * dx + dy * dy)


def shared_path(spark: SparkSession, tag: str) -> str:
    """A new path in the folder all executors share: spark.checkpoint.dir, or the warehouse where it is unset."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir")
    return f"{root.rstrip('/')}/frontier/{tag}-{uuid.uuid4().hex}"


def materialize(df: DataFrame, tag: str) -> DataFrame:
    """Write once to the shared folder and read back: cuts lineage and survives lost executors."""
    path = shared_path(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
