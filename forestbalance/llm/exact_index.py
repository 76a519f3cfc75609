"""Exact deduplication against a persistent digest index, in DataFrame operations only.

The index is a table bucketed and sorted by digest. New rows are dealt by digest into as many partitions as the index has
buckets, so the anti-join and the look-up read the index in place, without shuffling it; new digests are appended.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import SPACE, materialise


def normalised(text: Column) -> Column:
    """Runs of white space as one space; null as empty. Texts without a run or a foreign white space stay untouched."""
    text = F.coalesce(text, F.lit(""))
    return F.when(text.rlike(r"\x20\x20|[\x09-\x0D]"), F.regexp_replace(text, f"{SPACE}+", " ")).otherwise(text)


def digest(text: Column) -> Column:
    """SHA-256 (hex) of the normalised text in UTF-8."""
    return F.sha2(normalised(text).cast("binary"), 256)


class DigestIndex:
    """The table ``name`` (digest, keep_id, seen, batch), with a fixed number of buckets.

    With a ``path`` its files outlive the session: a later session names the same path and number of buckets. Every row says
    which batch added it, so a batch that failed half-way, or whose result was lost, is repeated under its name: it is judged
    against the other batches only and adds what is missing.
    """

    def __init__(self, spark: SparkSession, name: str | None = None, buckets: int = 64, path: str | None = None):
        self.spark, self.name, self.buckets, self.path = spark, name or f"digest_index_{uuid.uuid4().hex}", buckets, path
        if not self.exists():
            self._create()

    def _create(self) -> None:
        at = f" LOCATION '{self.path}'" if self.path else ""
        self.spark.sql(
            f"CREATE TABLE {self.name} (digest BINARY, keep_id BIGINT, seen BIGINT, batch STRING) USING parquet "
            f"CLUSTERED BY (digest) SORTED BY (digest) INTO {self.buckets} BUCKETS{at}"
        )

    def exists(self) -> bool:
        return self.spark.catalog.tableExists(self.name)

    def rows(self) -> DataFrame:
        return self.spark.table(self.name)

    def _write(self, groups: DataFrame, batch: str) -> None:
        mine = self.rows().filter(F.col("batch") == batch).select("digest").distinct().hint("merge")
        lacking = groups.join(mine, "digest", "left_anti")
        dealt = lacking.select("digest", F.col("keep_id").cast("long"), F.col("seen").cast("long"), F.lit(batch).alias("batch")).repartition(self.buckets, "digest").sortWithinPartitions("digest")
        dealt.write.insertInto(self.name)

    def drop(self) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {self.name}")

    def ingest(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", batch: str | None = None) -> DataFrame:
        """Add ``docs``; one row each: doc_id, keep_id, group_size, kept, text_sha256.

        keep_id is the id the index holds for the digest, else the smallest id among the new equal texts; group_size counts
        the equal texts of this and all earlier batches. Rows that repeat an id and a text count each, and one of them stays.
        Null text counts as empty; null ids sort last; an empty table adds nothing and gives no rows. The same rows under a
        new batch keep none of them; under the name of an earlier batch they get the result that one had.
        """
        batch = batch or uuid.uuid4().hex
        prints = materialise(docs.select(F.col(id_col).alias("doc_id"), F.unhex(digest(F.col(text_col))).alias("digest")), "digests")
        # Map-side aggregation first: of a hot digest, one row a task goes on.
        groups = materialise(prints.groupBy("digest").agg(F.min("doc_id").alias("low"), F.count(F.lit(1)).alias("added")), "groups")
        held = self.rows().filter(F.col("batch") != batch).groupBy("digest").agg(F.min("keep_id").alias("keep_id"), F.sum("seen").alias("seen")).hint("merge")
        fresh = groups.join(held, "digest", "left_anti").select("digest", F.col("low").alias("keep_id"), F.col("added").alias("total"), F.lit(True).alias("new"), "added")
        known = groups.join(held, "digest").select("digest", "keep_id", (F.col("added") + F.col("seen")).alias("total"), F.lit(False).alias("new"), "added")
        fates = materialise(fresh.union(known), "fates")
        self._write(fates.select("digest", "keep_id", F.col("added").alias("seen")), batch)
        twin = Window.partitionBy("digest", "doc_id").orderBy("doc_id")
        told = prints.withColumn("copy", F.row_number().over(twin)).join(fates.drop("added"), "digest")
        return told.select(
            F.col("doc_id").alias(id_col),
            "keep_id",
            F.col("total").cast("long").alias("group_size"),
            (F.col("new") & F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("copy") == 1)).alias("kept"),
            F.lower(F.hex("digest")).alias("text_sha256"),
        )
