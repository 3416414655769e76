"""Connected components of a link table, by alternating star contractions.

Each round hangs a node's larger neighbours on the smallest node it knows, then its smaller ones, so that a
component of any shape becomes a star in a number of rounds that grows with the logarithm of its size. A round is
two aggregations with partial minima and two joins; nothing but one row per round reaches the driver. Links are tables in
the shared folder, and of more than SPLIT_LINKS links the minima too: a join then reads both of its sides through a
shuffle of their own, which is what adaptive execution needs to split the partition of a node with very many neighbours.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve.scratch import Scratch

SPLIT_LINKS = 5_000_000


def _larger_to_least(links: DataFrame, keep) -> DataFrame:
    """Every neighbour above a node is hung on the least node of that node's neighbourhood."""
    both = links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = keep(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("root")))
    return (
        both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("root").alias("b"))
        .where("a <> b").distinct()
    )


def _smaller_to_least(links: DataFrame, keep) -> DataFrame:
    """Every neighbour below a node, and the node, are hung on the least of them."""
    down = links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = keep(down.groupBy("a").agg(F.min("b").alias("root")))
    moved = down.join(least, "a").select(F.col("b").alias("a"), F.col("root").alias("b"))
    return moved.unionByName(least.select("a", F.col("root").alias("b"))).where("a <> b").distinct()


def components(links: DataFrame, scratch: Scratch) -> DataFrame:
    """``links`` (a, b) of an orderable type, any direction -> (node, root): the least node of each node's component.

    Nodes without a link have no row. Loops and repeated links are harmless; nulls must be left out before.
    """
    now, path = scratch.put(links.select("a", "b").where("a <> b").distinct())
    keep = scratch.keep if now.count() > SPLIT_LINKS else lambda df: df
    while True:
        nxt, new_path = scratch.put(_smaller_to_least(keep(_larger_to_least(now, keep)), keep))
        scratch.drop(path)
        now, path = nxt, new_path
        # Stars are what is wanted: nobody has two links upwards, and nobody is above some and below others.
        ends = now.select(F.col("a").alias("node"), F.lit(1).alias("up"), F.lit(0).alias("down")).unionByName(
            now.select(F.col("b").alias("node"), F.lit(0).alias("up"), F.lit(1).alias("down")))
        each = ends.groupBy("node").agg(F.sum("up").alias("ups"), F.max("down").alias("downs"))
        if not each.where("ups > 1 OR ups > 0 AND downs > 0").take(1):
            return now.select(F.col("a").alias("node"), F.col("b").alias("root"))
