"""Exact deduplication against a persistent digest index that is bucketed and sorted by digest.

The main path uses DataFrame functions only.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import cut, fresh_path, shuffle_width

WHITESPACE_RUN = r"[\x20\x09-\x0D]+"


def normalised_text(text: Column) -> Column:
    """Each run of space, tab and line controls as one space; null as the empty text."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), WHITESPACE_RUN, " ")


class DigestIndex:
    """The digests seen so far, in a table bucketed and sorted by digest.

    A batch is reduced to one row a digest (map-side combine, so a group of copies of any size is one row a
    task), anti-joined with the index by sort and merge (the index side needs no exchange), and what is new
    is appended. Then each document looks up who stays; that join has an exchange on both sides, which
    adaptive execution splits where a digest is hot.
    """

    def __init__(self, spark: SparkSession, path: str | None = None, name: str | None = None, buckets: int | None = None):
        self.spark = spark
        self.path = path or fresh_path(spark, "digest-index")
        self.name = name or f"digest_index_{uuid.uuid4().hex}"
        self.buckets = buckets or shuffle_width(spark)
        if not spark.catalog.tableExists(self.name):
            spark.sql(
                f"CREATE TABLE {self.name} (digest BINARY, keep_id BIGINT, batch STRING) USING parquet"
                f" CLUSTERED BY (digest) SORTED BY (digest) INTO {self.buckets} BUCKETS LOCATION '{self.path}'"
            )

    def entries(self) -> DataFrame:
        return self.spark.table(self.name)

    def absorb(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", batch: str | None = None) -> DataFrame:
        """One row per row of ``docs``: doc_id, keep_id, group_size, kept, text_sha256.

        ``batch`` names the batch. A job that was lost after its digests were appended can be run again under the
        same name: digests of its own batch are no copies to it, so the same documents stay. Without a name
        each call is a batch of its own.

        Of equal texts the one already indexed stays, else the smallest doc_id of the batch (a null doc_id
        counts as largest; of rows that repeat a doc_id one stays). group_size counts the rows of the batch
        with that text. Null and empty texts are equal to each other. Other columns of ``docs`` are ignored,
        whatever their names. An empty table gives an empty result.
        """
        batch = batch or uuid.uuid4().hex
        digests = cut(
            docs.select(
                F.col(id_col).cast("long").alias("doc_id"),
                F.unhex(F.sha2(normalised_text(F.col(text_col)), 256)).alias("digest"),
            ).withColumn("row_id", F.monotonically_increasing_id()),
            "digests",
        )
        order = F.struct(F.col("doc_id").isNull().alias("last"), F.col("doc_id"), F.col("row_id"))
        groups = digests.groupBy("digest").agg(F.min(order).alias("first"), F.count(F.lit(1)).alias("group_size"))
        groups = cut(groups, "digest-groups")
        fresh = groups.hint("merge").join(self.entries().hint("merge"), "digest", "left_anti").select(
            "digest", F.col("first.doc_id").alias("keep_id"), F.lit(batch).alias("batch")
        )
        (
            fresh.repartition(self.buckets, "digest")
            .sortWithinPartitions("digest")
            .write.format("parquet")
            .mode("append")
            .insertInto(self.name)
        )
        verdicts = cut(
            groups.hint("merge").join(self.entries().select("digest", "keep_id", (F.col("batch") == batch).alias("now")).hint("merge"), "digest").select(
                # Which of the rows that repeat the kept doc_id stays is this run's choice.
                "digest", "group_size", "keep_id", F.col("first.row_id").alias("keep_row"), (F.col("now") & F.col("first.doc_id").eqNullSafe(F.col("keep_id"))).alias("now")
            ),
            "digest-verdicts",
        )
        return digests.join(verdicts, "digest").select(
            "doc_id",
            "keep_id",
            "group_size",
            (F.col("now") & (F.col("row_id") == F.col("keep_row"))).alias("kept"),
            F.lower(F.hex("digest")).alias("text_sha256"),
        )


def drop_copies(docs: DataFrame, index: DigestIndex | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns. Rows that repeat both doc_id and text stay together."""
    verdicts = (index or DigestIndex(docs.sparkSession)).absorb(docs, id_col, text_col)
    stay = verdicts.where("kept").select(F.struct("doc_id", F.unhex("text_sha256").alias("digest")).alias("stay"))
    # The document is one struct until the end, so no name of its columns can clash.
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"))
    same = F.col(f"row.`{id_col}`").cast("long").eqNullSafe(F.col("stay.doc_id"))
    digest = F.unhex(F.sha2(normalised_text(F.col(f"row.`{text_col}`")), 256))
    return rows.join(stay, same & (digest == F.col("stay.digest")), "left_semi").select(*[F.col(f"row.`{c}`").alias(c) for c in docs.columns])
