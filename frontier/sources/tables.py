"""Readers and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """Parquet, ORC, CSV or JSON; text formats want a schema, so that no pass is spent on guessing one."""
    if kind in ("csv", "json") and schema is None:
        raise ValueError(f"{kind} needs a schema")
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def write_hits(session, path: str, every: int = 100) -> int:
    """Run a session to its end and append its points (in order of discovery) in parts of `every`; returns their number."""
    spark, total = session.df.sparkSession, 0
    while len(session.work):
        found = session.next(every)
        if len(found):
            rows = [(total + i, [float(v) for v in row]) for i, row in enumerate(found)]
            spark.createDataFrame(rows, "i long, point array<double>").coalesce(1).write.mode("append").parquet(path)
            total += len(found)
    return total


def to_noop(df: DataFrame) -> None:
    """Run a plan for its time only."""
    df.write.format("noop").mode("overwrite").save()
