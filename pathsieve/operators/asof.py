"""Joins in time: the row in force at a moment, and rows within an interval after another."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def as_of(rows: DataFrame, versions: DataFrame, ts: str, valid_from: str, key: str | None = None, bucket: str = "day") -> DataFrame:
    """Each of ``rows`` with the columns of the latest version at or before it (null if there is none).

    Both sides meet in the time bucket, in one running window per key and bucket that keeps only the version last seen;
    the last version of every earlier bucket is carried forward over the small table of buckets. Of versions with the
    same moment the greatest counts. Choose a bucket that a task can sort: nothing is gathered, but a bucket is one task's.
    """
    keys = [key] if key else []
    payload = [c for c in versions.columns if c not in keys]
    version = F.struct(F.col(valid_from).alias("__t"), *payload)
    held = versions.select(*keys, F.date_trunc(bucket, valid_from).alias("__b"), version.alias("__v"), F.col(valid_from).alias("__at"))
    last = held.groupBy(*keys, "__b").agg(F.max("__v").alias("__last"))
    marked = rows.select(*keys, F.date_trunc(bucket, ts).alias("__b"), F.col(ts).alias("__at"), F.struct(*rows.columns).alias("__row"))
    spine = marked.select(*keys, "__b").union(last.select(*keys, "__b")).distinct().join(last, [*keys, "__b"], "left")
    over = f"OVER ({'PARTITION BY ' + key if key else ''} ORDER BY __b ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)"
    before = spine.select(*keys, "__b", F.expr(f"last(__last, true) {over}").alias("__before"))
    both = marked.unionByName(held, allowMissingColumns=True)
    running = f"OVER (PARTITION BY {', '.join([*keys, '__b'])} ORDER BY __at, __row IS NOT NULL, __v ROWS UNBOUNDED PRECEDING)"
    seen = both.withColumn("__seen", F.expr(f"last(__v, true) {running}")).where("__row IS NOT NULL")
    met = seen.join(before, [*keys, "__b"], "left").withColumn("__found", F.coalesce("__seen", "__before"))
    return met.select(*(F.col(f"__row.{c}").alias(c) for c in rows.columns), *(F.col(f"__found.{c}").alias(c) for c in payload))


def interval_join(anchors: DataFrame, rows: DataFrame, key: str, ts: str, span: str) -> DataFrame:
    """Pairs with equal ``key`` where the row is later than the anchor by at most ``span``.

    Anchors are put into the two time slots of ``span`` that their interval can touch, rows into their own, so that key and
    slot join by equality.
    """
    slot = lambda c: F.window(c, span)["start"]
    a = anchors.withColumnRenamed(ts, "__from")
    a = a.withColumn("__slot", F.explode(F.array(slot("__from"), slot(F.expr(f"__from + INTERVAL {span}")))))
    b = rows.withColumn("__slot", slot(ts))
    met = a.join(b, [key, "__slot"]).where((F.col(ts) > F.col("__from")) & (F.col(ts) <= F.expr(f"__from + INTERVAL {span}")))
    return met.drop("__slot", "__from", ts)
