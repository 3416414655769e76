"""Near-duplicates by the similarity of their word shingles: SimHash balls find the pairs, whole shingle sets verify them.

Two texts are alike if their sets of WORDS-word shingles have a Jaccard similarity of SIMILARITY or more. At 0.8 two
SimHash fingerprints differ in about 15 % of their bits, some 10 of 64, so a ball wide enough over a whole fingerprint has
millions of points. The ball is therefore drawn over blocks: a fingerprint has BLOCKS blocks of 16 bits, each emits its 17 points
within one bit, and texts whose blocks differ in two bits or fewer meet. As 16 bits alone would bring strangers together, a
point carries a min-wise shingle beside the block, which alike texts share with a probability equal to their similarity.
At 0.8 a block and its shingle meet with probability 0.56 x 0.8, so 10 blocks miss 0.3 % of such pairs, and fewer the more
alike they are. Whoever meets is verified by the whole sets.

Texts with equal blocks would meet at all 17 points; as they meet at the block itself, a point that all reach by turning over the
same bit is left out, and so is a pair that does. A block's value beside its min-wise shingle is a cell: the texts of a cell
have all 17 points in common, so points are drawn, counted and given leaders by cells, of which copies have few, and not by texts.

At points with at most CROWD texts all pairs are verified. In a crowd the members are compared with LEADERS drawn by hash, the
same ones at every point where they can be. What the links found so far leave outside a crowd's largest component may still be like
any of the crowd; a join on the rarest shingles finds those pairs. Of two alike sets in a common order the first shingle
they share is among the first fifth of the larger and the first ninth of the smaller (at 0.8), and leaves enough behind it in both. Rarest
come first, so what a whole crowd shares brings no pair together, and no alike pair that meets at a point is left out.

A-Z is lower-cased, words are cut at ASCII white space; a text of fewer words has one shingle, a null or empty text or one
of white space alone none, and texts without shingles are alike. Rows with an equal set are one node. A document is known by
its ``doc_id``: rows that repeat an id are one document, and a row without an id is never removed. An empty table gives no rows;
further columns are kept by ``keep_first``.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve.llm.batches import slices
from pathsieve.llm.components import components
from pathsieve.llm.simhash_ball import BLOCK, shingle_hashes
from pathsieve.scratch import Scratch
from pathsieve.session import ship

WORDS, SIMILARITY = 5, 0.8
BLOCKS, BLOCK_BITS, CROWD, LEADERS = 10, 16, 24, 3
#: Ids of documents to verify are broadcast up to so many, counted first; more are joined by shuffle.
BROADCAST_IDS = 2_000_000
#: Buckets of shingles whose counts order the shingles of crowds; the counts, so many at most, go to the driver and to the workers.
RARITY = 1 << 17
#: Of which so many stand in a row.
ABREAST = 64
WORDS_64 = -(-BLOCKS * BLOCK_BITS // 64)
#: Width of the parity sketch; texts of some thousand shingles outgrow it and are verified by their sets alone.
ODD_BITS = 512
#: Names a cell: the point of the block itself.
CELL = "xxhash64(b, block, least)"
PRINTED = "doc_id long, node binary, bits array<long>, mins array<long>, n long, odd array<long>"


def _mixed(h: np.ndarray, seed: int) -> np.ndarray:
    """Another 64-bit hash of the same shingles, by multiplication and shifts."""
    x = h ^ np.uint64(0x9E3779B97F4A7C15 * (seed + 1) & 0xFFFFFFFFFFFFFFFF)
    for factor in (0xBF58476D1CE4E5B9, 0x94D049BB133111EB):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(factor)
    return x ^ (x >> np.uint64(31))


def shingle_set(text: str | None, words: int = WORDS) -> np.ndarray:
    """The distinct shingles of a whole text as sorted 64-bit hashes."""
    return np.unique(shingle_hashes(text, words))


def parity(shingles: np.ndarray) -> list[int]:
    """ODD_BITS bits in 64-bit words: a bit is 1 if an odd number of the set's shingles fall on it."""
    hit = np.bincount((_mixed(shingles, 200) % np.uint64(ODD_BITS)).astype(np.int64), minlength=ODD_BITS) & 1
    return np.packbits(hit.astype(np.uint8)).view(">i8").tolist()


def printed(shingles: np.ndarray) -> tuple[bytes, list[int], list[int], int, list[int]]:
    """(name of the set, fingerprint in 64-bit words, a min-wise hash per block, size of the set, its parity sketch)."""
    name = hashlib.blake2b(shingles.tobytes(), digest_size=16).digest()
    n = len(shingles)
    if not n:
        return name, [0] * WORDS_64, [0] * BLOCKS, 0, parity(shingles)
    bits = []
    for k in range(WORDS_64):
        ones = np.zeros(64, np.int64)
        for lo in range(0, n, BLOCK):
            h = _mixed(shingles[lo : lo + BLOCK], k).astype(">u8")
            ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int32)
        bits.append(int(np.frombuffer(np.packbits(ones * 2 > n).tobytes(), ">i8")[0]))
    return name, bits, [int(_mixed(shingles, 100 + k).min().view(np.int64)) for k in range(BLOCKS)], n, parity(shingles)


def fingerprints(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """doc_id, node (the set's name), bits, mins, n, odd."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 1):
            got = [printed(shingle_set(t, words)) for t in batch.column(1).to_pylist()]
            kinds = (pa.binary(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.int64(), pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array([g[i] for g in got], kind) for i, kind in enumerate(kinds))], ["doc_id", "node", "bits", "mins", "n", "odd"])

    ship(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, PRINTED)


def _cells(nodes: DataFrame) -> DataFrame:
    """(id, b, block, least): a row per block, its value beside its min-wise shingle."""
    per_word = 64 // BLOCK_BITS
    rows = [{"b": b, "w": b // per_word, "s": BLOCK_BITS * (b % per_word)} for b in range(BLOCKS)]
    table = F.from_json(F.lit(str(rows).replace("'", '"')), "array<struct<b:int,w:int,s:int>>")
    block = F.expr(f"shiftrightunsigned(bits[v.w], v.s) & {(1 << BLOCK_BITS) - 1}L").alias("block")
    return nodes.select("id", "bits", "mins", F.explode(table).alias("v")).select("id", F.col("v.b").alias("b"), block, F.expr("mins[v.b]").alias("least"))


def _points(cells: DataFrame) -> DataFrame:
    """(cell, size, flip, point): every cell's points within one bit, ``size`` texts at each; flip 0 is the block itself."""
    rows = [{"f": f, "m": m} for f, m in enumerate((0, *(1 << i for i in range(BLOCK_BITS))))]
    table = F.from_json(F.lit(str(rows).replace("'", '"')), "array<struct<f:tinyint,m:bigint>>")
    key = ("b", "block", "least")
    spread = cells.select(*key).repartition(int(cells.sparkSession.conf.get("spark.sql.shuffle.partitions")), *key)
    sized = spread.groupBy(*key).agg(F.count(F.lit(1)).alias("size"))
    return sized.withColumn("v", F.explode(table)).select(F.expr(CELL).alias("cell"), "size", F.col("v.f").alias("flip"), F.xxhash64("b", F.expr("block ^ v.m"), "least").alias("point"))


def _fits(similarity: float) -> F.Column:
    """Whether the sketches oa, ob and sizes na, nb leave room for ``similarity``: sets that alike share all but that part of their sizes."""
    apart = " + ".join(f"bit_count(oa[{k}] ^ ob[{k}])" for k in range(ODD_BITS // 64))
    room = (F.col("na") + F.col("nb")) * F.lit((1 - similarity) / (1 + similarity)) + 1e-6
    return (F.expr(apart) <= room) & (F.abs(F.col("na") - F.col("nb")) <= room)


def _pairs(a: DataFrame, b: DataFrame, on: str, test: str, similarity: float) -> DataFrame:
    """Distinct pairs (a, b) of ids beside the same ``on`` that may be alike; both sides have id, n, odd and flip, of which a test may speak as fa, fb."""
    to = {"id": "", "n": "n", "odd": "o", "flip": "f"}
    a, b = (df.select(on, *(F.col(c).alias(to[c] + side) for c in to if c in df.columns)) for df, side in ((a, "a"), (b, "b")))
    met = a.join(b.hint("merge"), on).where(F.expr(test) & _fits(similarity))
    return met.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def _leaders(crowd: DataFrame, inside: DataFrame) -> DataFrame:
    """(cell, id) of the leaders of a cell's points, from a crowd's (point, cell) and (cell, id)."""
    own = inside.groupBy("cell").agg(*(F.min(F.struct(F.xxhash64("id", F.lit(k)).alias("h"), "id")).alias(f"l{k}") for k in range(LEADERS)))
    drawn = crowd.join(own.hint("merge"), "cell").groupBy("point").agg(*(F.min(f"l{k}")["id"].alias(f"l{k}") for k in range(LEADERS)))
    sets = crowd.join(drawn.hint("merge"), "point").select("cell", *drawn.columns[1:]).distinct()
    return sets.select("cell", F.explode(F.array(*drawn.columns[1:])).alias("id")).distinct()


def _sets(docs: DataFrame, named: DataFrame, words: int) -> DataFrame:
    """(id, shingles) of the nodes named (id, node, first), from the text of the document ``first``."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 2):
            ids, out = [], []
            for i, node, text in zip(*(c.to_pylist() for c in batch.columns)):
                shingles = shingle_set(text, words)
                if hashlib.blake2b(shingles.tobytes(), digest_size=16).digest() == node:  # rows that repeat an id may differ
                    ids.append(i)
                    out.append(shingles.view(np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(out, pa.list_(pa.int64()))], ["id", "shingles"])

    small = named.count() <= BROADCAST_IDS
    rows = docs.select(F.col("doc_id").cast("long").alias("first"), F.col("text").cast("string").alias("text"))
    met = rows.join(F.broadcast(named) if small else named.hint("merge"), "first")
    return met.select("id", "node", "text").mapInArrow(run, "id long, shingles array<long>").dropDuplicates(["id"])


def _possible(pairs: DataFrame, nodes: DataFrame, similarity: float) -> DataFrame:
    """The pairs whose sketches and sizes leave room for ``similarity``."""
    side = lambda c: nodes.select(F.col("id").alias(c), F.col("n").alias(f"n{c}"), F.col("odd").alias(f"o{c}"))
    return pairs.join(side("a"), "a").join(side("b"), "b").where(_fits(similarity)).select("a", "b")


def _named_sets(ids: DataFrame, nodes: DataFrame, docs: DataFrame, words: int, scratch: Scratch) -> DataFrame:
    """(id, shingles) of the nodes ``ids``, written."""
    return scratch.keep(_sets(docs, scratch.keep(nodes.select("id", "node", "first").join(ids, "id")), words))


def _verified(pairs: DataFrame, sets: DataFrame, similarity: float, scratch: Scratch) -> DataFrame:
    """The pairs of a written table that are alike, by the shingle sets of their whole texts."""
    side = lambda c: sets.select(F.col("id").alias(c), F.col("shingles").alias(f"s{c}"))
    met = pairs.join(side("a"), "a").join(side("b"), "b")
    both = F.size(F.array_intersect("sa", "sb"))
    alike = both >= F.lit(similarity) * (F.size("sa") + F.size("sb") - both) - 1e-9
    return scratch.keep(met.where(alike).select("a", "b"))


def _heads(members: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """(id, root, loose, n, at, core, shingle): the first shingles of every member's set, rarest first, that an alike set may share first.

    ``core`` marks those that count beside a set at least as large. Any common order serves; rarity is counted by buckets of shingles.
    """
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((RARITY // ABREAST, ABREAST), np.int64)
        for batch in slices(batches, 0):
            total += np.bincount(batch.column(0).flatten().to_numpy() & (RARITY - 1), minlength=RARITY).reshape(total.shape)
        some = np.flatnonzero(total.any(axis=1))
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int64()), *(pa.array(c, pa.int64()) for c in total[some].T)], ["k", *columns])

    columns = [f"c{k}" for k in range(ABREAST)]
    counted = sets.select("shingles").mapInArrow(count, ", ".join(f"{c} long" for c in ("k", *columns)))
    often = np.zeros((RARITY // ABREAST, ABREAST), np.int64)
    for k, *counts in counted.groupBy("k").agg(*(F.sum(c).alias(c) for c in columns)).collect():
        often[k] = counts
    often = often.reshape(-1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 3):
            parts, held = [], batch.column(3)
            sets_of = np.split(held.flatten().to_numpy(), np.cumsum(held.value_lengths().to_numpy())[:-1])
            for i, root, loose, each in zip(*(c.to_pylist() for c in batch.columns[:3]), sets_of):
                n = len(each)
                few = n - int(np.ceil(2 * similarity / (1 + similarity) * n - 1e-6)) + 1
                each = each[np.lexsort((each, often[each & (RARITY - 1)]))][: n - int(np.ceil(similarity * n - 1e-6)) + 1]
                at = np.arange(len(each))
                parts.append([*(np.full(len(each), v) for v in (i, root, loose, n)), at, at < few, each])
            if parts:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c), kind) for c, kind in zip(zip(*parts), kinds)], names)

    names = ["id", "root", "loose", "n", "at", "core", "shingle"]
    kinds = [pa.int64(), pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.bool_(), pa.int64()]
    met = sets.join(members, "id").select("id", "root", "loose", "shingles")
    return met.mapInArrow(run, "id long, root long, loose boolean, n long, at long, core boolean, shingle long")


def _late(heads: DataFrame, similarity: float) -> DataFrame:
    """Distinct pairs (a, b) of members of different components, one of them loose, that may be alike by their first shared shingle."""
    large, small = (heads.select("shingle", *(F.col(c).alias(f"{c}_{side}") for c in ("id", "root", "loose", "n", "at", "core"))) for side in "xy")
    small = small.where("core_y").hint("merge")
    shared = F.lit(similarity / (1 + similarity)) * (F.col("n_x") + F.col("n_y")) - 1e-6
    fits = F.expr("root_x <> root_y AND (n_y < n_x OR n_y = n_x AND id_y < id_x)") & (F.least(F.expr("n_x - at_x"), F.expr("n_y - at_y")) >= shared)
    met = [large.where(one).join(small.where(other), "shingle").where(fits) for one, other in (("loose_x", "true"), ("NOT loose_x", "loose_y"))]
    return met[0].unionByName(met[1]).select(F.least("id_x", "id_y").alias("a"), F.greatest("id_x", "id_y").alias("b")).distinct()


def near_duplicates(docs: DataFrame, words: int = WORDS, similarity: float = SIMILARITY) -> DataFrame:
    """doc_id, component_id (the least doc_id reachable over links, itself included; null for rows without an id)."""
    scratch = Scratch(docs.sparkSession, "alike")
    each = scratch.keep(fingerprints(docs, words))
    nodes = each.where("doc_id IS NOT NULL").groupBy("node").agg(F.min("doc_id").alias("first"), *(F.first(c).alias(c) for c in ("bits", "mins", "n", "odd")))
    nodes = scratch.keep(nodes.withColumn("id", F.monotonically_increasing_id()))  # written, so an id stays what it is
    cells = _cells(nodes)
    points = _points(cells)
    sized = points.groupBy("point").agg(F.sum("size").alias("n"), F.min("flip").alias("low"), F.max("flip").alias("high"))
    sized = sized.where("n > 1 AND (low = 0 OR low <> high)").select("point", "n")
    met = scratch.keep(points.join(sized.hint("merge"), "point"))
    texts, sketches = cells.select(F.expr(CELL).alias("cell"), "id"), nodes.select("id", "n", "odd")
    few = met.where(F.col("n") <= CROWD).select("point", "cell", "flip").join(texts.hint("merge"), "cell").join(sketches.hint("merge"), "id")
    few = scratch.keep(few.select("point", "flip", "id", "n", "odd"))
    crowd = met.where(F.col("n") > CROWD).select("point", "cell")
    inside = scratch.keep(texts.join(crowd.select("cell").distinct().hint("merge"), "cell").join(sketches.hint("merge"), "id"))
    led = _pairs(inside, _leaders(crowd, inside).join(sketches.hint("merge"), "id"), "cell", "a <> b", similarity)
    tried = scratch.keep(_pairs(few, few, "point", "a < b AND (fa <> fb OR fa = 0)", similarity).unionByName(led).distinct())
    ends = tried.select(F.explode(F.array("a", "b")).alias("id")).distinct()
    links = _verified(tried, _named_sets(ends, nodes, docs, words, scratch), similarity, scratch)
    stars = scratch.keep(components(links, scratch))
    rooted = scratch.keep(inside.join(stars.withColumnRenamed("node", "id"), "id", "left").select("cell", "id", F.coalesce("root", "id").alias("root")))
    parts = rooted.groupBy("cell", "root").agg(F.count(F.lit(1)).alias("size"))
    sizes = crowd.join(parts.hint("merge"), "cell").groupBy("point", "root").agg(F.sum("size").alias("size"))
    hubs = scratch.keep(sizes.groupBy("point").agg(F.max(F.struct("size", "root"))["root"].alias("hub"), F.count(F.lit(1)).alias("parts")).where("parts > 1"))
    torn = crowd.join(hubs.select("point", "hub").hint("merge"), "point").groupBy("cell").agg(F.min("hub").alias("low"), F.max("hub").alias("high"))
    loose = F.max(F.expr("root <> low OR root <> high")).alias("loose")  # of some point of the cell it isn't in the hub
    members = scratch.keep(rooted.join(torn.hint("merge"), "cell").groupBy("id").agg(F.first("root").alias("root"), loose))
    sets = _named_sets(members.select("id"), nodes, docs, words, scratch)
    late = _possible(_late(scratch.keep(_heads(members, sets, similarity)), similarity), nodes, similarity)
    more = _verified(scratch.keep(late.join(tried.hint("merge"), ["a", "b"], "left_anti")), sets, similarity, scratch)
    roots = scratch.keep(components(stars.select(F.col("node").alias("a"), F.col("root").alias("b")).unionByName(more), scratch))
    named = scratch.keep(nodes.select("id", "node", "first").join(roots.withColumnRenamed("node", "id"), "id", "left").select("node", "first", F.coalesce("root", "id").alias("root")))
    least = scratch.keep(named.groupBy("root").agg(F.min("first").alias("component_id")))
    classes = scratch.keep(named.join(least.hint("merge"), "root").select("node", "component_id"))
    known = each.where("doc_id IS NOT NULL").select("doc_id", "node").join(classes.hint("merge"), "node").select("doc_id", "component_id")
    return known.unionByName(each.where("doc_id IS NULL").select("doc_id", F.lit(None).cast("long").alias("component_id")))


def keep_first(docs: DataFrame, words: int = WORDS, similarity: float = SIMILARITY) -> DataFrame:
    """The rows of ``docs`` with one document of each component left (the least doc_id), all columns kept."""
    gone = near_duplicates(docs, words, similarity).where("doc_id > component_id").select(F.col("doc_id").alias("__id")).distinct()
    return docs.join(gone.hint("merge"), docs["doc_id"] == F.col("__id"), "left_anti")
