"""What may be broadcast: only a side whose bytes are known, or estimated from its own rows, to be within a bound."""

from __future__ import annotations

import pickle

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A side of at most so many bytes is broadcast. Beyond it sides are joined by shuffle, or taken in chunks of this size.
BROADCAST_BYTES = 256 << 20
_PROBES = 500


def estimated(rows: list) -> int:
    """Bytes of some rows, from evenly spaced ones of them."""
    if not rows:
        return 0
    probes = rows[:: max(1, len(rows) // _PROBES)]
    return len(rows) * (len(pickle.dumps(probes)) // len(probes) + 1)


def side(spark: SparkSession, rows: list, schema: str, limit: int | None = None) -> DataFrame:
    """Rows of metadata as one side of a join: broadcast within the bound, else merged by shuffle."""
    df = spark.createDataFrame(rows, schema)
    return F.broadcast(df) if estimated(rows) <= (BROADCAST_BYTES if limit is None else limit) else df.hint("merge")


def chunks(rows: list, limit: int | None = None) -> list[list]:
    """The rows in runs that are each within the bound."""
    limit = BROADCAST_BYTES if limit is None else limit
    n = max(1, -(-estimated(rows) // limit))
    each = max(1, -(-len(rows) // n))
    return [rows[i : i + each] for i in range(0, len(rows), each)] or [[]]


def with_every(df: DataFrame, ids: list[int], name: str = "query_id") -> DataFrame:
    """``df`` with each of some ids per row; the ids travel as one array in a row of their own, not as literals of the plan."""
    parts = [df.sparkSession.createDataFrame([(0, part)], f"__k int, __ids array<long>") for part in chunks(ids)]
    rows = [df.withColumn("__k", F.lit(0)).join(F.broadcast(p), "__k").withColumn(name, F.explode("__ids")).drop("__k", "__ids") for p in parts]
    out = rows[0]
    for more in rows[1:]:
        out = out.unionByName(more)
    return out
