"""Exact dedup on a persistent digest index.

The index is a table bucketed and sorted by digest. New documents are digested in
one pass; one row per digest of the batch meets the index in a sort-merge
anti-join, in which the index is neither shuffled nor sorted again, and only
digests that are new are appended.

Texts are equal when they are identical after each run of whitespace became one
space. Defined results: a null text counts as empty; of equal texts the row with
the smallest id stays (a null id counts as largest); of rows that repeat id and
text exactly one stays; an empty table gives an empty result; other columns,
whatever their names, are neither read nor changed.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fresh_path, materialise_small, spare_names

#: Runs of whitespace other than a single space: only these have to be replaced.
_RUN = r"[\x09-\x0D][\x20\x09-\x0D]*|\x20[\x20\x09-\x0D]+"


def text_digest(text: Column) -> Column:
    """SHA-256 of the normalised text in UTF-8, in lowercase hex."""
    return F.sha2(F.regexp_replace(F.coalesce(text, F.lit("")), _RUN, " "), 256)


class DigestIndex:
    """(digest, keep_id) of every text seen so far, in a table bucketed and sorted by digest."""

    def __init__(self, spark: SparkSession, path: str, buckets: int):
        self.spark, self.path, self.buckets = spark, path, buckets
        self.name = f"digest_index_{uuid.uuid4().hex}"
        spark.sql(
            f"CREATE TABLE {self.name} (digest BINARY, keep_id BIGINT) USING parquet "
            f"CLUSTERED BY (digest) SORTED BY (digest) INTO {buckets} BUCKETS LOCATION '{path}'"
        )

    @classmethod
    def open(cls, spark: SparkSession, path: str | None = None, buckets: int | None = None) -> DigestIndex:
        """Opens the index at ``path``, or starts an empty one. The number of buckets must be the one it was made with."""
        return cls(spark, path or fresh_path(spark, "digest-index"), buckets or int(spark.conf.get("spark.sql.shuffle.partitions")))

    def rows(self) -> DataFrame:
        return self.spark.table(self.name)

    def compact(self) -> DigestIndex:
        """A new index with one sorted file a bucket, where many appends left several; the old one can be deleted then."""
        new = DigestIndex.open(self.spark, None, self.buckets)
        self.rows().repartition(self.buckets, "digest").sortWithinPartitions("digest").write.insertInto(new.name)
        return new

    def ingest(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
        """Decides on every row of ``docs`` and adds their new digests.

        Returns id, digest (binary), keep_id, group_size (rows of this batch with
        the text) and kept. A second run over the same batch keeps nothing, as its
        texts are known by then; an append that failed leaves the index as it was.
        """
        seen = materialise_small(
            docs.select(F.col(id_col).cast("long").alias("id"), F.unhex(text_digest(F.col(text_col))).alias("digest"), F.monotonically_increasing_id().alias("row")),
            "digests",
        )
        first = F.struct(F.col("id").isNull().alias("no_id"), "id", "row")
        groups = materialise_small(seen.groupBy("digest").agg(F.min(first).alias("first"), F.count("*").alias("group_size")), "digest-groups")
        known = materialise_small(groups.select("digest").join(self.rows().hint("merge"), "digest"), "digests-known")
        fresh = groups.join(self.rows().hint("merge"), "digest", "left_anti")
        fresh.select("digest", F.col("first.id").alias("keep_id")).repartition(self.buckets, "digest").sortWithinPartitions("digest").write.insertInto(self.name)
        decided = groups.join(known.withColumn("was", F.lit(True)), "digest", "left")
        return seen.join(decided, "digest").select(
            "id",
            "digest",
            F.when(F.col("was"), F.col("keep_id")).otherwise(F.col("first.id")).alias("keep_id"),
            "group_size",
            (F.col("was").isNull() & (F.col("row") == F.col("first.row"))).alias("kept"),
        )


def exact_dedup(docs: DataFrame, index: DigestIndex | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256."""
    index = index or DigestIndex.open(docs.sparkSession)
    return index.ingest(docs, id_col, text_col).select(
        F.col("id").alias("doc_id"), "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256")
    )


def drop_exact_copies(docs: DataFrame, index: DigestIndex | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay, with their columns as they were."""
    index = index or DigestIndex.open(docs.sparkSession)
    decided = index.ingest(docs, id_col, text_col)
    key, own, other = spare_names(docs, "dedup_digest", "dedup_id", "dedup_other")
    keys = decided.groupBy("id", "digest").agg(F.max("kept").alias("kept"), F.count("*").alias("n")).where("kept")
    keys = keys.select(F.col("id").alias(own), F.col("digest").alias(other), "n")
    same = F.col(id_col).cast("long").eqNullSafe(F.col(own)) & (F.col(key) == F.col(other))
    marked = docs.withColumn(key, F.unhex(text_digest(F.col(text_col))))
    alone = marked.join(keys.where("n = 1").drop("n"), same, "left_semi")
    repeated = marked.join(keys.where("n > 1").drop("n"), same, "left_semi").dropDuplicates([id_col, key])
    return alone.unionByName(repeated).drop(key)
