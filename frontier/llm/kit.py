"""Shared Spark helpers of the text operators: shared-folder tables, shipping, components.

Intermediate tables are written as Parquet into the folder that all executors share
(``spark.checkpoint.dir``), never into executor-local storage, so a lost executor only
costs the tasks that were running on it.
"""

from __future__ import annotations

import sys
import uuid

from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def ship(name: str) -> None:
    """Pickle the functions of module `name` by value: executors need no copy of the package."""
    cloudpickle.register_pickle_by_value(sys.modules[name])


ship(__name__)


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir, or the warehouse where it is unset."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    return (root or spark.conf.get("spark.sql.warehouse.dir")).rstrip("/") + "/frontier_llm"


def shared_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


#: Whether the shuffle files of a statement go when it ends; otherwise they stay until the driver collects its garbage.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def materialize(df: DataFrame, tag: str) -> DataFrame:
    """Write `df` once to the shared folder and read it back: cuts lineage, survives lost executors.

    The shuffle files of the write are deleted with its end, as nothing reads them again.
    """
    path, conf = shared_path(df.sparkSession, tag), df.sparkSession.conf
    before = conf.get(CLEANUP, "false")
    conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        conf.set(CLEANUP, before)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._shared_path = path
    return out


def discard(df: DataFrame) -> None:
    """Delete the files behind a table made by materialize() that no later plan reads."""
    path = getattr(df, "_shared_path", None)
    if path:
        jvm = df.sparkSession.sparkContext._jvm
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def small_batches(spark: SparkSession, rows: int = 1000, size: int = 8 << 20) -> None:
    """Send texts to Python workers at most `rows` and about `size` bytes at a time (runtime settings of the session).

    Documents run to megabytes; the default of 10,000 rows would make the batches held by the JVM
    and by each worker as large as a hundred of them.
    """
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= rows:
        spark.conf.set(key, rows)
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    now = str(spark.conf.get(key, "64m")).rstrip("b")
    if not (now.isdigit() and 0 < int(now) <= size):
        spark.conf.set(key, size)


def likely_among(df: DataFrame, ids: DataFrame, key: str = "doc_id", most_words: int = 1 << 20) -> DataFrame:
    """The rows of `df` whose `key` is one of `ids` (a column `key`), and a few others: a join with `ids` has to follow.

    One bit an id in a broadcast table of at most `most_words` words, sixteen bits for each id while
    they last; of more ids more others get through, but no row of theirs is lost. So the join
    deals out about the rows it keeps, not all of `df`.
    """
    words = min(most_words, 1 << max(0, ids.count() // 4).bit_length())
    word, bit = f"pmod(xxhash64({key}), {words})", f"cast(pmod(shiftright(xxhash64({key}), 32), 64) as int)"
    bits = ids.select(F.col(key).cast("long").alias(key)).groupBy(F.expr(word).alias("_word")).agg(F.expr(f"bit_or(shiftleft(1L, {bit}))").alias("_bits"))
    return df.join(F.broadcast(bits), F.expr(f"_word = {word} and (shiftright(_bits, {bit}) & 1L) = 1L"), "left_semi")


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, label): the smallest node reachable from each node of the edge table (a, b).

    Alternating large-star and small-star rounds: every round is two grouped minima and
    two joins, both split by the adaptive skew rule, so a hub with millions of links is
    never gathered in one place. Rounds end when the edge table stops changing; only two
    numbers a round reach the driver.
    """
    spark = edges.sparkSession
    now = materialize(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "cc")
    mark = None
    for _ in range(max_rounds):
        both = now.select("u", "v").unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        large = materialize(large, "cc")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        joined = large.join(least, "u")
        small = joined.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v"))).distinct()
        small = materialize(small, "cc")
        seen = tuple(small.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        discard(now)
        discard(large)
        now = small
        if seen == mark:
            break
        mark = seen
    else:
        raise RuntimeError("components did not settle; raise max_rounds")
    roots = now.select(F.col("v").alias("node")).distinct().withColumn("label", F.col("node"))
    return now.select(F.col("u").alias("node"), F.col("v").alias("label")).unionByName(roots)


def hadoop_exists(spark: SparkSession, path: str) -> bool:
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return bool(target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(target))
