"""Where documents come from and go to."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from pathsieve.shred import markup


def markup_files(spark: SparkSession, path: str) -> DataFrame:
    """One document per file: doc_id (hash of the path), body."""
    return spark.read.text(path, wholetext=True).select(F.xxhash64(F.input_file_name()).alias("doc_id"), F.col("value").alias("body"))


def subtrees(spark: SparkSession, path: str, row_tag: str, schema: str) -> DataFrame:
    """Very large documents read subtree by subtree with the built-in XML source."""
    return spark.read.format("xml").option("rowTag", row_tag).schema(schema).load(path)


def arrivals(spark: SparkSession, path: str, schema: str) -> DataFrame:
    """A directory of Parquet files as a stream."""
    return spark.readStream.schema(schema).parquet(path)


def split_well_formed(docs: DataFrame, html: bool = False) -> tuple[DataFrame, DataFrame]:
    """(documents that strict reading can take, documents for the quarantine table)."""
    bad = markup.ill_formed(docs, html)
    return docs.join(bad, "doc_id", "left_anti"), docs.join(bad, "doc_id", "left_semi")


class _Part(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class _Replay(DataSourceReader):
    def __init__(self, options):
        self.count, self.parts = int(options.get("count", 100)), int(options.get("partitions", 4))

    def partitions(self):
        step = -(-self.count // self.parts)
        return [_Part(k, min(k + step, self.count)) for k in range(0, self.count, step)]

    def read(self, partition: _Part) -> Iterator[tuple]:
        for k in range(partition.lo, partition.hi):
            yield k, f"<doc n=\"{k}\"><para>{k % 7}</para>{'<note/>' if k % 3 == 0 else ''}</doc>"


class ReplaySource(DataSource):
    """``spark.dataSource.register(ReplaySource)``: made-up documents for load tests, option count."""

    @classmethod
    def name(cls) -> str:
        return "sieve_replay"

    def schema(self) -> str:
        return "doc_id long, body string"

    def reader(self, schema) -> DataSourceReader:
        return _Replay(self.options)
