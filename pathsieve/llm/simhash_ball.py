"""SimHash near-duplicates by meeting in the middle of Hamming balls, without loss of any link.

Two fingerprints at distance 2r or less have a point within r of both. Sending each fingerprint to every point
within r of itself finds all links by one equality shuffle. On all 64 bits with 2r = 4 that is 2,081 points a
fingerprint, some 60 times the input in shuffled bytes. As the two 32-bit halves share the 4 differing bits, one half differs in at most
2, so production meets in the middle of that half: 1 + 32 points for either half (66 rows), then verifies the
whole distance. At crowded points (near copies by the thousand) members gather round a leader first; a crowd that this
leaves in more than one component is settled by comparing the few outside its hub with it, or, if they aren't few, by
opening it into points of the *whole* word within 2 bits, where whoever meets is within 4 bits by the triangle
inequality, so that a star on the least member replaces the pairs. No step emits the pairs of a group without bound.

A text is A-Z lower-cased, cut into words at ASCII white space and shingled into four words (fewer words: the
whole sequence); bit k of the fingerprint is set if more than half of the shingles' XXH64 (seed 42) have it set.
Null and empty texts and those of white space alone have fingerprint zero and are linked like any other.
Repeated rows and equal fingerprints are one node of the graph; a null ``doc_id`` gets a row and is never the least
of a component that has other ids. An empty table gives no rows; further columns are ignored. The pipeline's stage is
``simhash_texts``, which asks for similar shingle sets instead of near fingerprints.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve.llm.components import components
from pathsieve.scratch import Scratch
from pathsieve.session import ship

SHINGLE_WORDS, SEED, RADIUS = 4, 42, 4
#: At a point with at most CROWD fingerprints all pairs are verified. In a crowd, members gather round a leader; up to
#: APART that stay outside are compared with the whole crowd, beyond that the crowd is opened.
CROWD, APART = 24, 512
#: Shingle hashes whose bits are counted at once.
BLOCK = 1 << 15


def shingle_hashes(text: str | None, words: int) -> np.ndarray:
    """XXH64 of every shingle of a whole text, in order and with repeats."""
    parts = (text or "").encode("utf-8", "replace").lower().split()
    if not parts:
        return np.zeros(0, np.uint64)
    digest = xxhash.xxh64_intdigest
    n = max(1, len(parts) - words + 1)
    joined, ends, at = b" ".join(parts), [], -1
    for p in parts:
        at += 1 + len(p)
        ends.append(at)
    starts = [0, *(e + 1 for e in ends[: n - 1])]
    last = ends[min(words, len(parts)) - 1 :]
    return np.fromiter((digest(joined[s:e], SEED) for s, e in zip(starts, last)), np.uint64, n)


def fingerprint(text: str | None, words: int = SHINGLE_WORDS) -> int:
    """The unsigned 64-bit fingerprint of a whole text."""
    hashes = shingle_hashes(text, words).astype(">u8")
    n = len(hashes)
    if not n:
        return 0
    ones = np.zeros(64, np.int64)
    for lo in range(0, n, BLOCK):
        bits = np.unpackbits(hashes[lo : lo + BLOCK].view(np.uint8).reshape(-1, 8), axis=1)
        ones += bits.sum(axis=0, dtype=np.int32)
    return int.from_bytes(np.packbits(ones * 2 > n).tobytes(), "big")


def _fingerprints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        got = [fingerprint(t) for t in batch.column(1).to_pylist()]
        signed = np.array(got, np.uint64).view(np.int64)
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(signed, pa.int64())], ["doc_id", "fp"])


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, fp (the fingerprint's 64 bits as a signed long)."""
    ship(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(_fingerprints, "doc_id long, fp long")


def _signed(value: int) -> int:
    return value - (1 << 64) if value >= 1 << 63 else value


def _masks(bits: range, flips: range) -> list[int]:
    return [_signed(sum(1 << b for b in c)) for k in flips for c in combinations(bits, k)]


def _points(fps: DataFrame) -> DataFrame:
    """fp -> (half, flips, point): the points within one bit of either half; the other half's bits are cleared."""
    low, high = range(32), range(32, 64)
    rows = [(h, int(m != 0), m) for h, half in enumerate((low, high)) for m in _masks(half, range(2))]
    table = F.from_json(
        F.lit(str([{"h": h, "f": f, "m": m} for h, f, m in rows]).replace("'", '"')), "array<struct<h:int,f:int,m:bigint>>"
    )
    half_bits = F.when(F.col("v.h") == 0, F.lit(0xFFFFFFFF)).otherwise(F.lit(_signed(0xFFFFFFFF00000000)))
    return fps.select("fp", F.explode(table).alias("v")).select(
        "fp", F.col("v.h").alias("half"), F.col("v.f").alias("flips"),
        F.col("fp").bitwiseXOR(F.col("v.m")).bitwiseAND(half_bits).alias("point"),
    )


def _near(a: str, b: str) -> F.Column:
    return F.bit_count(F.col(a).bitwiseXOR(F.col(b))) <= RADIUS


def _meetings(fps: DataFrame, scratch: Scratch) -> DataFrame:
    """(half, point, flips, fp, n) where n > 1 fingerprints share a point."""
    # The fingerprints fill few partitions, their points sixty times as many rows.
    points = _points(fps.repartition(int(fps.sparkSession.conf.get("spark.sql.shuffle.partitions")), "fp"))
    sized = points.groupBy("half", "point").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    return scratch.keep(points.join(sized.hint("merge"), ["half", "point"]))


def _first_links(met: DataFrame) -> DataFrame:
    """Verified pairs of points with few fingerprints; in crowds, who lies within RADIUS of a leader drawn by hash."""
    few = met.where(F.col("n") <= CROWD).select("half", "point", "fp")
    other = few.select("half", "point", F.col("fp").alias("b"))
    pairs = few.withColumnRenamed("fp", "a").join(other.hint("merge"), ["half", "point"]).where((F.col("a") < F.col("b")) & _near("a", "b"))
    crowd = met.where(F.col("n") > CROWD)
    leaders = crowd.groupBy("half", "point").agg(F.min(F.struct(F.xxhash64("fp", "point").alias("h"), "fp"))["fp"].alias("a"))
    led = crowd.join(leaders.hint("merge"), ["half", "point"]).where((F.col("a") != F.col("fp")) & _near("a", "fp"))
    return pairs.select("a", "b").unionByName(led.select("a", F.col("fp").alias("b"))).distinct()


def _late_links(met: DataFrame, roots: DataFrame, scratch: Scratch) -> DataFrame:
    """Links in crowds between what the first links left apart.

    A crowd's hub is its most frequent component. Where at most APART members are outside it, each of them is compared
    with the whole crowd (APART comparisons a member at most); else the crowd is opened into points of the whole word,
    where whoever meets is within RADIUS. Either way the work grows with the crowd, not with its square.
    """
    crowd = met.where(F.col("n") > CROWD).join(roots.withColumnRenamed("node", "fp"), "fp", "left")
    crowd = crowd.select("half", "point", "flips", "fp", F.coalesce("root", "fp").alias("root"))
    parts = crowd.groupBy("half", "point", "root").agg(F.count(F.lit(1)).alias("size"))
    hubs = parts.groupBy("half", "point").agg(F.max(F.struct("size", "root")).alias("top"), F.sum("size").alias("all")).where("all > top.size")
    hubs = hubs.select("half", "point", F.col("top.root").alias("hub"), (F.col("all") - F.col("top.size")).alias("apart"))
    torn = scratch.keep(crowd.join(hubs.hint("merge"), ["half", "point"]))
    loose = torn.where((F.col("apart") <= APART) & (F.col("root") != F.col("hub"))).select("half", "point", F.col("fp").alias("b"), F.col("root").alias("b_root"))
    compared = torn.where(F.col("apart") <= APART).withColumnRenamed("fp", "a").join(loose.hint("merge"), ["half", "point"])
    compared = compared.where((F.col("root") != F.col("b_root")) & _near("a", "b")).select("a", "b")
    return compared.unionByName(_opened(torn.where(F.col("apart") > APART))).distinct()


def _opened(crowd: DataFrame) -> DataFrame:
    """Stars of the points of the whole word within RADIUS / 2 of the crowd's members (half, point, flips, fp)."""
    opened = [
        crowd.where((F.col("half") == h) & (F.col("flips") == f)).select(
            "fp", F.explode(F.transform(F.from_json(F.lit(str(_masks(rest, range(3 - f)))), "array<bigint>"),
                                        lambda m: F.col("fp").bitwiseXOR(m))).alias("mine"), "point",
        ).select("fp", (F.col("mine").bitwiseAND(F.lit(keep)).bitwiseOR(F.col("point"))).alias("whole"))
        for h, rest, keep in ((0, range(32, 64), _signed(0xFFFFFFFF00000000)), (1, range(32), 0xFFFFFFFF))
        for f in (0, 1)
    ]
    whole = opened[0]
    for more in opened[1:]:
        whole = whole.unionByName(more)
    least = whole.groupBy("whole").agg(F.min("fp").alias("a"), F.max("fp").alias("z")).where("a <> z")
    return whole.join(least.hint("merge"), "whole").where("fp <> a").select("a", F.col("fp").alias("b"))


def _roots(fps: DataFrame, scratch: Scratch) -> DataFrame:
    """(node, root): the component of every linked fingerprint."""
    met = _meetings(fps, scratch)
    first = scratch.keep(components(_first_links(met), scratch))
    rooted = lambda c, to: F.coalesce(F.col(to), F.col(c))
    late = _late_links(met, first, scratch)
    late = late.join(first.select(F.col("node").alias("a"), F.col("root").alias("ra")), "a", "left")
    late = late.join(first.select(F.col("node").alias("b"), F.col("root").alias("rb")), "b", "left")
    late = late.select(rooted("a", "ra").alias("a"), rooted("b", "rb").alias("b")).distinct()
    merged = scratch.keep(components(late, scratch))
    moved = first.join(merged.select(F.col("node").alias("root"), F.col("root").alias("to")), "root", "left")
    moved = moved.select("node", F.coalesce("to", "root").alias("root"))
    # Roots and lone fingerprints that only a late link moved have no row in the first table.
    return moved.unionByName(merged.join(first.select("node").hint("merge"), "node", "left_anti"))


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id (the least doc_id reachable over links, itself included)."""
    scratch = Scratch(docs.sparkSession, "simhash")
    each = scratch.keep(fingerprints(docs))
    fps = scratch.keep(each.groupBy("fp").agg(F.min("doc_id").alias("first")))
    roots = _roots(fps.select("fp"), scratch)
    named = fps.join(roots.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    # The least ids are a table of their own, so that a giant component's partition can be split in the join.
    least = scratch.keep(named.groupBy("root").agg(F.min("first").alias("component_id")))
    classes = named.select("fp", "root").join(least.hint("merge"), "root").select("fp", "component_id")
    return each.join(classes.hint("merge"), "fp").select(
        "doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id"
    )
