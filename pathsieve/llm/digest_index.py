"""Exact deduplication against a persistent digest index, DataFrame operations only.

Texts are equal when identical after every run of space, tab, line feed, vertical tab, form feed or carriage
return becomes one space; a null text counts as an empty one. The index is a table bucketed and sorted by the
SHA-256 digest of the normalised text. A new batch is pre-aggregated to one row per digest, which is a table of its own so
that the aggregation comes before the join; it is sort-merge anti-joined against the index, and what is new is appended.
The index is read by its buckets and never shuffled. Spark sorts a bucket again when it reads it, as a bucket has one sorted
file per batch. Of equal texts in the first batch that has them, the smallest ``doc_id`` stays; an owner already in
the index keeps its place in later batches.

Edge cases: an empty table gives no rows; rows of equal ``doc_id`` are separate rows of one group (each counts in
``group_size``, and only one may stay: ``keep_id`` is that id and all rows carrying it are marked kept unless
``deduplicate`` is used, which keeps exactly one row); null ids sort last; further columns are carried along by
``deduplicate`` and never by ``classify``.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathsieve.scratch import Scratch

SPACE_RUN = r"[\x20\x09-\x0D]+"


def digest_of(text: str | F.Column) -> F.Column:
    """SHA-256 (32 bytes) of the normalised text in UTF-8."""
    col = F.col(text) if isinstance(text, str) else text
    return F.unhex(F.sha2(F.regexp_replace(F.coalesce(col, F.lit("")), SPACE_RUN, " "), 256))


class DigestIndex:
    """A bucketed, sorted table of (digest, owner, batch); ``merge`` is the only writer.

    ``buckets`` fixes the number of files a batch writes and the width of the anti-join; some thousands fit 100 TB.
    """

    def __init__(self, spark: SparkSession, table: str | None = None, buckets: int = 32):
        self.spark, self.buckets = spark, buckets
        self.table = table or f"digest_index_{uuid.uuid4().hex[:12]}"

    def exists(self) -> bool:
        return self.spark.catalog.tableExists(self.table)

    def read(self) -> DataFrame:
        return self.spark.table(self.table)

    def drop(self) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {self.table}")

    def next_batch(self) -> int:
        """One more than the greatest batch number so far."""
        return 1 + (self.read().agg(F.max("batch")).first()[0] or 0) if self.exists() else 1

    def merge(self, digests: DataFrame, batch: int) -> DataFrame:
        """Append the digests that the index lacks, one row each with its owner; returns the index.

        ``digests`` has ``digest`` and ``doc_id``. A rerun of a batch under its number appends nothing new, so a job that
        fails after the append can be run again.
        """
        first = Scratch(self.spark, "batch").keep(digests.groupBy("digest").agg(F.min("doc_id").alias("owner")))
        if self.exists():
            first = first.join(self.read().select("digest").hint("merge"), "digest", "left_anti")
        (
            first.withColumn("batch", F.lit(batch))
            .repartition(self.buckets, "digest")
            .write.mode("append").format("parquet")
            .bucketBy(self.buckets, "digest").sortBy("digest")
            .saveAsTable(self.table)
        )
        return self.read()


def classify(docs: DataFrame, index: DigestIndex, batches: int = 1) -> DataFrame:
    """One row per row of ``docs``: doc_id, keep_id, group_size, kept, text_sha256.

    ``group_size`` counts these rows of the text. Texts are read once: ids and digests are written and reread. They enter the
    index in ``batches`` ranges of ids, ascending and null ids last, so that the smallest id of a text is there first.
    Counts are partial before they move, and rows meet their group through a sort-merge join on the digest, whose large
    partitions adaptive execution splits.
    """
    digests = Scratch(docs.sparkSession, "digests").keep(docs.select("doc_id", digest_of("text").alias("digest")))
    ends = digests.agg(F.min("doc_id").cast("decimal(20,0)").alias("lo"), F.max("doc_id").cast("decimal(20,0)").alias("hi")).first()
    lo, hi = int(ends.lo or 0), int(ends.hi or 0)
    cuts = [lo + (hi - lo + 1) * k // batches for k in range(1, batches)]
    place = F.coalesce(sum(((F.col("doc_id") >= c).cast("int") for c in cuts), F.lit(0)), F.lit(batches - 1))
    batch = index.next_batch()
    for k in range(batches):
        owners = index.merge(digests.where(place == k), batch + k).select("digest", "owner")
    sizes = digests.groupBy("digest").agg(F.count(F.lit(1)).alias("group_size"))
    groups = sizes.join(owners.hint("merge"), "digest")
    return digests.join(groups.hint("merge"), "digest").select(
        "doc_id",
        F.col("owner").alias("keep_id"),
        "group_size",
        F.col("doc_id").eqNullSafe(F.col("owner")).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )


def deduplicate(docs: DataFrame, index: DigestIndex, batch: int | None = None) -> DataFrame:
    """The rows of ``docs`` whose text the index did not have, one per text, with all their columns.

    ``batch`` is a number of this call's own, by default the next one; the number of an earlier call names its rerun, which
    returns the same rows. Only ids and digests are shuffled for the decision. Whole rows then move once, by digest and id
    together, so that the copies of one text spread over all tasks. Repeated rows (same id, same text) leave one row.
    """
    batch = index.next_batch() if batch is None else batch
    keys = [F.coalesce("doc_id", F.lit(0)).alias("__k"), F.col("doc_id").isNull().alias("__n")]
    rows = docs.select("*", digest_of("text").alias("__d"), *keys)
    owners = index.merge(rows.select("doc_id", F.col("__d").alias("digest")), batch)
    mine = owners.where(F.col("batch") == batch).select(F.col("digest").alias("__d"), F.coalesce("owner", F.lit(0)).alias("__k"), F.col("owner").isNull().alias("__n"))
    kept = rows.join(mine.hint("merge"), ["__d", "__k", "__n"], "left_semi")
    return kept.dropDuplicates(["__d", "__k", "__n"]).select(*docs.columns)
