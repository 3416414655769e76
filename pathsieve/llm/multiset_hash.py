"""Document fingerprints that add up: homomorphic multiset hashes of paragraphs, DataFrame operations only.

A fingerprint has two parts, both sums of vectors hashed from pieces of the text, lane by lane modulo 2^32:

* ``strong``: 16 lanes, a paragraph's vector being its SHA-512 cut into sixteen words. Paragraphs are
  the non-blank lines. Equal multisets of paragraphs have equal sums whatever their order.
* ``sketch``: 128 lanes, a clause's vector being the signs of its two 64-bit hashes; no text of less than 2^31 clauses
  wraps. Clauses end with a line or sentence or behind a word that ends in one of CUT, so what is put before a text moves
  no boundary behind it; only runs of 160 characters without such an end are cut by position. Sums of sign vectors keep
  inner products, so the cosine of two sketches estimates how much text two documents share, to about 0.09.

``combine`` and ``remove`` insert and delete paragraphs' sums without rereading the rest of the text. The string
form is the hexadecimal of all lanes in order. Null, empty and blank texts have the all-zero fingerprint. Sums are
for telling texts apart, not against an adversary who may choose many paragraphs. Repeated rows have equal fingerprints
and follow one another; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve.scratch import Scratch

STRONG_LANES, SKETCH_LANES = 16, 128
CUT = "dglmuyDGLMUY"
CLAUSE = rf"[^\n.!?]{{1,160}}?(?:(?<=[{CUT}])[ \t]+|(?=[\n.!?])|\z)|[^\n.!?]{{160}}"
#: Rows that share a window task at most (ids being unique), cells that one window may order, and cells that are broadcast.
GROUP_ROWS, MOST_CELLS, BROADCAST_CELLS = 2000, 65536, 2_000_000


def vector(text: str) -> F.Column:
    """struct<strong array<bigint>, sketch array<bigint>> of a string column."""
    paragraphs = f"filter(split({text}, '\\\\n'), p -> length(trim(p)) > 0)"
    strong = (
        f"transform(array(transform({paragraphs}, p -> sha2(p, 512))), hs -> transform(sequence(1, {8 * STRONG_LANES - 7}, 8), "
        "i -> pmod(aggregate(hs, 0L, (s, h) -> s + cast(conv(substr(h, i, 8), 16, 10) as bigint)), 4294967296L)))[0]"
    )

    def counts(lanes: int) -> str:
        """How many hashes have each of 64 bits; so many bits share a long, each with a field wide enough for the count."""
        width = 64 // lanes
        mask = sum(1 << (width * k) for k in range(lanes))
        part = f"transform(sequence(0, {width - 1}), j -> aggregate(hs, 0L, (s, h) -> s + (shiftrightunsigned(h, j) & {mask}L)))"
        fields = ", ".join(f"transform(c, v -> shiftrightunsigned(v, {width * k}) & {(1 << width) - 1}L)" for k in range(lanes))
        return f"transform(array({part}), c -> concat({fields}))[0]"

    block = f"IF(size(hs) < 32768, {counts(4)}, {counts(2)})"
    clauses = f"transform(filter(regexp_extract_all({text}, r'{CLAUSE}', 0), c -> length(trim(c)) > 0), c -> xxhash64(trim(c)))"
    sketch = (
        f"transform(array({clauses}), own -> transform(flatten(transform(array(own, transform(own, h -> xxhash64(h))), hs -> {block})), "
        "n -> pmod(2 * n - size(own), 4294967296L)))[0]"
    )
    return F.struct(F.expr(strong).alias("strong"), F.expr(sketch).alias("sketch"))


def _lanewise(a: str, b: str, sign: str) -> F.Column:
    part = lambda name: F.expr(f"zip_with({a}.{name}, {b}.{name}, (x, y) -> pmod(x {sign} y, 4294967296L))").alias(name)
    return F.struct(part("strong"), part("sketch"))


def combine(a: str, b: str) -> F.Column:
    """The fingerprint of the union of two multisets (insertion)."""
    return _lanewise(a, b, "+")


def remove(a: str, b: str) -> F.Column:
    """The fingerprint of what is left when b's paragraphs leave a (deletion)."""
    return _lanewise(a, b, "-")


def as_hex(vec: str) -> F.Column:
    return F.expr(
        f"lower(concat(array_join(transform({vec}.strong, v -> lpad(hex(v), 8, '0')), ''), "
        f"array_join(transform({vec}.sketch, v -> lpad(hex(v), 8, '0')), '')))"
    )


def likeness(a: str, b: str) -> F.Column:
    """1 for equal fingerprints, else the cosine of the sketches read as signed lanes, at least 0."""
    signed = lambda v: f"transform({v}.sketch, x -> cast(if(x >= 2147483648L, x - 4294967296L, x) as double))"
    dot = lambda x, y: f"aggregate(zip_with({x}, {y}, (p, q) -> p * q), 0D, (s, t) -> s + t)"
    return F.expr(
        f"CASE WHEN {a} = {b} THEN 1D ELSE transform(array(named_struct('a', {signed(a)}, 'b', {signed(b)})), z -> "
        f"greatest(0D, least(1D, coalesce(try_divide({dot('z.a', 'z.b')}, "
        f"sqrt({dot('z.a', 'z.a')}) * sqrt({dot('z.b', 'z.b')})), 0D))))[0] END"
    )


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint: one row per row of ``docs``, no shuffle."""
    text = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("__text"))
    return text.select("doc_id", vector("__text").alias("__vec")).select("doc_id", as_hex("__vec").alias("fingerprint"))


def _above(cells: DataFrame, scratch: Scratch) -> DataFrame:
    """cell, above: the next higher cell (null above the highest). ``cells`` has distinct (cell struct<known, at>).

    Few cells are ordered in one window. More are ordered within blocks of MOST_CELLS numbers, and the blocks by the same method.
    """
    if len(cells.take(MOST_CELLS + 1)) <= MOST_CELLS:
        return cells.selectExpr("cell", "lead(cell) OVER (ORDER BY cell) AS above")
    blocked = cells.selectExpr("cell", f"named_struct('known', cell.known, 'at', cast(floor(cell.at / {MOST_CELLS}) as bigint)) AS block")
    lowest = scratch.keep(blocked.groupBy("block").agg(F.min("cell").alias("lowest")))
    over = _above(lowest.select(F.col("block").alias("cell")), scratch).select(F.col("cell").alias("block"), F.col("above").alias("next"))
    over = over.join(lowest.select(F.col("block").alias("next"), "lowest"), "next").select("block", "lowest")
    inner = blocked.selectExpr("cell", "block", "lead(cell) OVER (PARTITION BY block ORDER BY cell) AS above")
    return inner.join(over, "block", "left").select("cell", F.coalesce("above", "lowest").alias("above"))


def with_next(rows: DataFrame, carried: list[str]) -> DataFrame:
    """``rows`` (doc_id and ``carried``) with next_<c> of the next document, descending doc_id; after the last, the first.

    Ids are cut into cells of equal width, a cell being one window group. The width is GROUP_ROWS ids, or as much wider as ids
    are sparse if no cell then holds more than four times that; as ids are unique, no spacing of them fills a cell. The first
    document of each cell also visits the cell above, and the first of all the lowest: only these move twice. Rows of equal
    id follow one another by the hash of what they carry; rows without an id come last, in the order of that hash, in cells
    of their own.
    """
    scratch = Scratch(rows.sparkSession, "cells")
    hashed = F.xxhash64(*carried)
    ids = scratch.keep(rows.select("doc_id", F.when(F.col("doc_id").isNull(), hashed).alias("hash")))
    seen = ids.agg(F.count("doc_id").alias("n"), F.count("hash").alias("nulls"), F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).first()
    stride = max(1, ((seen.hi or 0) - (seen.lo or 0) + 1) // max(1, seen.n))
    hash_width = min(1 << 62, (1 << 63) * GROUP_ROWS // max(1, seen.nulls))

    def cell(width: int, hash_col) -> F.Column:
        known = F.col("doc_id").isNotNull()
        at = F.expr(f"floor(cast(doc_id as decimal(20,0)) / {width})").cast("long")
        return F.struct(known.alias("known"), F.when(known, at).otherwise(F.floor(hash_col.cast("decimal(20,0)") / F.lit(hash_width)).cast("long")).alias("at"))

    width = GROUP_ROWS * stride
    if stride > 1 and ids.where("doc_id IS NOT NULL").groupBy(cell(width, F.col("hash"))).count().agg(F.max("count")).first()[0] > 4 * GROUP_ROWS:
        width = GROUP_ROWS
    heads = scratch.keep(ids.groupBy(cell(width, F.col("hash")).alias("cell")).agg(F.max(F.coalesce("doc_id", "hash")).alias("head")))
    visits = scratch.keep(_above(heads.select("cell"), scratch))
    lowest = heads.agg(F.min("cell").alias("c")).first().c
    heads = heads.join(visits, "cell").select(F.col("cell").alias("__at"), "head", "above")
    small = len(heads.select("head").take(BROADCAST_CELLS + 1)) <= BROADCAST_CELLS
    placed = rows.withColumn("__hash", hashed).withColumn("__cell", cell(width, F.col("__hash"))).withColumn("__key", F.coalesce("doc_id", "__hash"))
    marked = placed.join(F.broadcast(heads) if small else heads.hint("merge"), (placed["__cell"] == heads["__at"]) & (placed["__key"] == heads["head"]), "left")
    wrap = F.struct(F.lit(bool(lowest and lowest.known)).alias("known"), F.lit(lowest.at if lowest else 0).cast("long").alias("at"))
    stop = lambda c, visiting: F.struct(c.alias("c"), F.lit(visiting).alias("v"))
    stops = F.when(F.col("__at").isNull(), F.array(stop(F.col("__cell"), False))).otherwise(
        F.array(stop(F.col("__cell"), False), stop(F.coalesce("above", wrap), True)))
    moved = marked.select("doc_id", "__key", "__hash", *carried, F.explode(stops).alias("__s"))
    moved = moved.select("doc_id", "__key", "__hash", *carried, F.col("__s.c").alias("__c"), F.col("__s.v").alias("__v"))
    over = "OVER (PARTITION BY __c ORDER BY __v, __key DESC, __hash)"
    nexts = moved.select("doc_id", "__v", *carried, *(F.expr(f"lead({c}) {over}").alias(f"next_{c}") for c in carried))
    return nexts.where("NOT __v").drop("__v")


def edited(docs: DataFrame) -> DataFrame:
    """Per row: doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next.

    The edited text has its last floor(n/2) characters replaced by as many first ones of the next document.
    """
    own = docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("body"))
    own = own.select("doc_id", "body", vector("body").alias("vec"))
    rows = with_next(own, ["body", "vec"]).withColumn("n_chars", F.length("body").cast("long"))
    rows = rows.withColumn(
        "changed", F.expr("concat(left(body, cast(n_chars - n_chars div 2 as int)), left(next_body, cast(n_chars div 2 as int)))")
    ).drop("body", "next_body")
    rows = rows.select("doc_id", "n_chars", "vec", "next_vec", F.sha2("changed", 256).alias("edited_sha256"), vector("changed").alias("changed_vec"))
    return rows.select(
        "doc_id", "n_chars", "edited_sha256", as_hex("vec").alias("fingerprint"), as_hex("changed_vec").alias("edited_fingerprint"),
        likeness("vec", "changed_vec").alias("near_edited"), likeness("vec", "next_vec").alias("near_next"),
    )
