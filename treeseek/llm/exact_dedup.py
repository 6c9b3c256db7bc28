"""Exact deduplication against a persistent digest index.

The index is a catalog table bucketed and sorted by digest. A batch is reduced
to one row per digest with map-side combining (so a text with billions of
copies costs one row per task), anti-joined with the index and appended.

Defined results: null text counts as empty. Texts are equal when identical
after lower-casing A-Z only. Of equal texts the row with the largest id stays;
rows that tie on the id, too, keep exactly one of them. Null ids are smallest.
An empty batch gives no rows and appends nothing. Extra columns of the input
are ignored by :func:`decide` and kept by :func:`keep_one`.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .cluster import stored
from .rows import MARK, numbered


def normalised(text: Column) -> Column:
    """A-Z lower-cased; all other characters as they are; null: empty."""
    return F.translate(F.coalesce(text, F.lit("")), string.ascii_uppercase, string.ascii_lowercase)


def digest(text: Column) -> Column:
    """SHA-256 of the normalised text as 32 bytes."""
    return F.unhex(F.sha2(normalised(text), 256))


class DigestIndex:
    """A bucketed, sorted table ``digest, keep_id, batch`` of all texts seen so far."""

    def __init__(self, spark: SparkSession, table: str, buckets: int = 64):
        self.spark, self.table, self.buckets = spark, table, buckets

    def exists(self) -> bool:
        return self.spark.catalog.tableExists(self.table)

    def frame(self) -> DataFrame:
        return self.spark.table(self.table)

    def append(self, groups: DataFrame, batch: str) -> None:
        """Add the digests that the index lacks (sort-merge anti-join without moving the index)."""
        new = groups.select("digest", "keep_id", F.lit(batch).alias("batch"))
        if not self.exists():
            self._add(new.where(F.lit(False)))
        self._add(new.join(self.frame().select("digest").hint("merge"), "digest", "left_anti"))

    def _add(self, new: DataFrame) -> None:
        (
            new.repartition(self.buckets, "digest")
            .write.mode("append").format("parquet")
            .bucketBy(self.buckets, "digest").sortBy("digest")
            .saveAsTable(self.table)
        )

    def drop(self) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {self.table}")


def decide(docs: DataFrame, index: DigestIndex | None = None, batch: str = "0", doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per row of ``docs``: ``doc_id, row_no, keep_id, group_size, kept, digest``.

    ``group_size`` counts the rows of the batch with an equal text; ``keep_id``
    is the id that stays (from an older batch where the index has the digest).
    """
    return _decide(docs, F.monotonically_increasing_id(), index, batch, doc_id, text)


def _decide(docs: DataFrame, number: Column, index: DigestIndex | None, batch: str, doc_id: str, text: str) -> DataFrame:
    rows = stored(docs.select(F.col(doc_id).alias("doc_id"), number.alias("row_no"), digest(F.col(text)).alias("digest")), "digests")
    groups = rows.groupBy("digest").agg(F.max(F.struct("doc_id", "row_no")).alias("top"), F.count("*").alias("group_size"))
    groups = groups.select("digest", F.col("top.doc_id").alias("keep_id"), F.col("top.row_no").alias("keep_row"), "group_size")
    if index is not None:
        groups = stored(groups, "digest-groups")
        index.append(groups, batch)
        # read back: a digest of this batch, also of an earlier run of it, is decided by the batch's own rows
        found = index.frame().select("digest", F.col("keep_id").alias("found_id"), (F.col("batch") != batch).alias("older")).hint("merge")
        groups = groups.join(found, "digest").select(
            "digest",
            F.when(F.col("older"), F.col("found_id")).otherwise(F.col("keep_id")).alias("keep_id"),
            F.when(F.col("older"), F.lit(-1)).otherwise(F.col("keep_row")).alias("keep_row"),
            "group_size",
        )
    return rows.join(groups, "digest").select("doc_id", "row_no", "keep_id", "group_size", (F.col("row_no") == F.col("keep_row")).alias("kept"), "digest")


def keep_one(docs: DataFrame, index: DigestIndex | None = None, batch: str = "0", doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns."""
    rows = numbered(docs)
    kept = _decide(rows, F.col(MARK), index, batch, doc_id, text).where("kept").select(F.col("row_no").alias(MARK))
    return rows.join(kept, MARK, "left_semi").drop(MARK)
