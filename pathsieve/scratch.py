"""Intermediate tables in the folder that all executors share.

A cut in the lineage is a Parquet table under ``spark.checkpoint.dir``: it outlives a lost executor, is
computed once (``DataFrame.checkpoint`` runs its plan twice unless persisted), and a later step can drop it.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Folders of intermediate tables that this process has made and not yet removed.
_MADE: list[str] = []


def shared_root(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; where it is unset, the warehouse on a cluster and a temporary folder on one machine."""
    conf = spark.sparkContext.getConf()
    if found := conf.get("spark.checkpoint.dir", None):
        return found.rstrip("/")
    master = conf.get("spark.master", "local")
    if master.startswith("local") and not master.startswith("local-cluster"):
        if not hasattr(shared_root, "own"):
            shared_root.own = tempfile.mkdtemp(prefix="pathsieve-")
        return f"file://{shared_root.own}"
    return f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/_scratch"


class Scratch:
    """One job's intermediate tables; ``put`` writes and rereads, ``drop`` deletes what is no longer read."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.root = f"{shared_root(spark)}/{label}-{uuid.uuid4().hex[:12]}"
        self.made = 0
        _MADE.append(self.root)

    def put(self, df: DataFrame) -> tuple[DataFrame, str]:
        self.made += 1
        path = f"{self.root}/{self.made:04d}"
        df.write.mode("overwrite").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path), path

    def keep(self, df: DataFrame) -> DataFrame:
        return self.put(df)[0]

    def drop(self, path: str) -> None:
        _delete(self.spark, path)


def _delete(spark: SparkSession, path: str) -> None:
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def clean(spark: SparkSession) -> int:
    """Remove all intermediate tables made so far; for when the results that read them have been written. Returns their number."""
    gone = 0
    while _MADE:
        _delete(spark, _MADE.pop())
        gone += 1
    return gone
