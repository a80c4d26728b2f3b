"""Exact dedup by a persistent digest index, bucketed and sorted by hash.

The index is a table in the shared folder with one row per distinct text: digest, the
document that stays, its length, and the size of the group it was first seen with. A new
batch is reduced to digests (texts are never shuffled), deduplicated within itself by a
grouped minimum that is partially summed before the shuffle, anti-joined with the index
by a sort-merge join whose index side is already bucketed, and appended.
Only DataFrame functions are used.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from frontier.llm.kit import hadoop_exists, materialize, shared_path

INDEX = "digest string, keep_id long, keep_chars int, group_size long"


def normalised(text):
    """The text without ASCII white space; null counts as empty."""
    out = F.coalesce(text.cast("string"), F.lit(""))
    for code in (32, 10, 9, 13, 11, 12):
        out = F.replace(out, F.lit(chr(code)), F.lit(""))
    return out


def digests(docs: DataFrame) -> DataFrame:
    """doc_id, digest (SHA-256 of the normalised text, hex) and chars (code points of the original)."""
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.sha2(F.encode(normalised(F.col("text")), "utf-8"), 256).alias("digest"),
        F.length(F.coalesce(F.col("text").cast("string"), F.lit(""))).alias("chars"),
    )


class DigestIndex:
    """A persistent index of text digests at `path`; opened if the files exist, else created empty."""

    def __init__(self, spark: SparkSession, path: str, buckets: int = 64):
        self.spark, self.path, self.buckets = spark, path, buckets
        self.name = f"digest_index_{uuid.uuid4().hex}"
        if hadoop_exists(spark, path):
            spark.sql(f"CREATE TABLE {self.name} (digest STRING, keep_id BIGINT, keep_chars INT, group_size BIGINT) USING parquet CLUSTERED BY (digest) SORTED BY (digest) INTO {buckets} BUCKETS LOCATION '{path}'")
        else:
            self._append(spark.createDataFrame([], INDEX))

    def _append(self, rows: DataFrame) -> None:
        dealt = rows.repartition(self.buckets, "digest")
        dealt.write.format("parquet").mode("append").bucketBy(self.buckets, "digest").sortBy("digest").option("path", self.path).saveAsTable(self.name)

    def rows(self) -> DataFrame:
        return self.spark.table(self.name)

    def add(self, docs: DataFrame) -> DataFrame:
        """Index a batch; returns doc_id, keep_id, group_size, kept, text_sha256 for each of its rows."""
        return self.decide(docs).drop("chars")

    def decide(self, docs: DataFrame) -> DataFrame:
        """The same as add(), with `chars`, the code points of the original text.

        Within a batch the row with the most code points in the original text stays, then the
        smallest doc_id; against earlier batches the document indexed first stays. group_size
        counts the rows of the batch in which a text was first seen.
        """
        found = materialize(digests(docs), "exact-digests")
        # null ids sort last, so a null keep_id means that no row of the group has an id
        best = F.min(F.struct((-F.col("chars")).alias("chars"), F.col("doc_id").isNull().alias("no_id"), F.col("doc_id").alias("id")))
        batch = found.groupBy("digest").agg(best.alias("best"), F.count(F.lit(1)).alias("group_size"))
        fresh = batch.select("digest", F.col("best.id").alias("keep_id"), (-F.col("best.chars")).alias("keep_chars"), "group_size")
        fresh = fresh.join(self.rows().select("digest").hint("merge"), "digest", "left_anti")
        self._append(materialize(fresh, "exact-fresh"))
        index = self.rows().select("digest", "keep_id", "keep_chars", "group_size")
        kept = F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("chars") == F.col("keep_chars"))
        return found.join(index, "digest").select("doc_id", "keep_id", "group_size", kept.alias("kept"), F.col("digest").alias("text_sha256"), "chars")


def exact_groups(docs: DataFrame, buckets: int = 64) -> DataFrame:
    """One row per row of `docs` (doc_id, text; other columns ignored), through an index of its own.

    Texts are equal when identical after deleting ASCII white space; null counts as empty.
    Ties in length go to the smallest doc_id; a null doc_id loses every tie. Of rows repeating a
    doc_id only those of the greatest length are kept; rows that repeat doc_id and length as well
    are the same document: each is returned and carries the same decision (drop_copies leaves one
    of them). An empty table gives no rows.
    """
    spark = docs.sparkSession
    return DigestIndex(spark, shared_path(spark, "digest-index"), buckets).add(docs)


def drop_copies(docs: DataFrame, buckets: int = 64) -> DataFrame:
    """One row of `docs` for each distinct text; columns unchanged.

    It is the row that exact_groups() keeps; of several such rows (equal in text, doc_id, null ids
    included, and length) any one. Null and empty texts are one text.
    """
    spark = docs.sparkSession
    decided = materialize(DigestIndex(spark, shared_path(spark, "digest-index"), buckets).decide(docs), "exact-decided")
    lost = decided.where("not kept").select(F.col("text_sha256").alias("_sha"), F.col("doc_id").alias("_id"), F.col("chars").alias("_chars")).distinct()
    # kept rows that are told apart by nothing: one of them stays
    tied = decided.where("kept").groupBy("text_sha256").count().where("count > 1").select(F.col("text_sha256").alias("_own_sha"))
    own = {
        "_own_sha": F.sha2(F.encode(normalised(docs["text"]), "utf-8"), 256), "_own_id": docs["doc_id"].cast("long"),
        "_own_chars": F.length(F.coalesce(docs["text"].cast("string"), F.lit(""))),
    }
    marked, lost = docs.withColumns(own), materialize(lost, "exact-lost")
    left = marked.join(lost, (F.col("_own_sha") == F.col("_sha")) & F.col("_own_id").eqNullSafe(F.col("_id")) & (F.col("_own_chars") == F.col("_chars")), "left_anti")
    tied = materialize(tied, "exact-tied")
    if not tied.isEmpty():
        left = left.join(tied, "_own_sha", "left_anti").unionByName(left.join(tied, "_own_sha", "left_semi").dropDuplicates(["_own_sha"]))
    return left.select(*docs.columns)
