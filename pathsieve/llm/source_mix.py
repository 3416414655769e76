"""Mixing sources to target weights, by whole documents repeated or drawn.

Sources in code-point order (null last) weigh 5, 2, 1, repeating, and share 150 % of all words. A source's target
stops at twice its size; what is cut off is shared anew by weight until no target is above. With the level found in
closed form (sources sorted by size over weight fill up first) a source's rate is target / size, and each document is emitted
floor(rate) times plus once more if its hash-seeded uniform draw is below the fraction.

The draw's seed belongs to the source: of SEEDS candidates the one whose words come nearest the target is taken,
all candidates being summed in the same pass. A draw depends on nothing but document and seed, so reruns and lost
tasks give the same mix.

A null text has no words and size 0; documents without words are taken by the same draw and add nothing. A source
of size 0 has rate 0. Repeated rows are drawn alike. An empty table gives an empty mix. Further columns stay.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve.scratch import Scratch

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS, SHARE, MOST_REPEATS, SEEDS = (5, 2, 1), 1.5, 2, 24
#: A plan of at most this many sources is broadcast; a larger one is joined by shuffle.
BROADCAST_SOURCES = 20_000


def n_words(text: str = "text") -> F.Column:
    return F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long")


def _draw(seed) -> F.Column:
    """A uniform number in [0, 1) from document and seed: 52 bits of an MD5, the same in other SQL engines."""
    key = F.concat_ws(":", F.lit(seed).cast("string") if isinstance(seed, int) else seed.cast("string"), F.col("doc_id").cast("string"))
    return F.conv(F.substring(F.md5(key.cast("binary")), 1, 13), 16, 10).cast("double") / F.lit(float(1 << 52))


def _taken(seed) -> F.Column:
    return (F.floor("rate") + F.when(_draw(seed) < F.col("rate") - F.floor("rate"), 1).otherwise(0)).cast("long")


def targets(sizes: DataFrame, weights: tuple = WEIGHTS, share: float = SHARE, repeats: float = MOST_REPEATS) -> DataFrame:
    """source, source_size, target, rate. The windows run over one row per source."""
    per = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    wheel = ", ".join(f"{float(w)}D" for w in weights)
    return sizes.sparkSession.sql(f"""
        WITH ranked AS (
          SELECT source, source_size, {float(repeats)}D * source_size AS cap,
                 element_at(array({wheel}), cast(pmod(row_number() OVER (ORDER BY source ASC NULLS LAST) - 1, {len(weights)}) + 1 AS int)) AS w,
                 {float(share)}D * sum(source_size) OVER () AS budget
          FROM {{per}}),
        filled AS (
          SELECT *, cap / w AS fills_at,
                 coalesce(sum(cap) OVER (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0D) AS full_before,
                 sum(w) OVER (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS w_left
          FROM ranked),
        leveled AS (
          SELECT *, max(CASE WHEN (budget - full_before) / w_left <= fills_at THEN (budget - full_before) / w_left END) OVER () AS level FROM filled)
        SELECT source, source_size, least(cap, w * coalesce(level, fills_at)) AS target,
               coalesce(try_divide(least(cap, w * coalesce(level, fills_at)), source_size), 0D) AS rate
        FROM leveled""", per=per)


def plan(sizes: DataFrame, **how) -> DataFrame:
    """source, source_size, target, rate, seed; ``sizes`` has doc_id, source and size."""
    spark = sizes.sparkSession
    aims = Scratch(spark, "mix").keep(targets(sizes, **how))
    rated = _with_plan(sizes, aims)
    sums = [F.sum(F.col("size") * _taken(k)).alias(f"s{k}") for k in range(SEEDS)]
    tried = rated.groupBy("source").agg(F.first("target").alias("t"), *sums)
    best = F.array_min(F.array(*(F.struct(F.abs(F.col(f"s{k}") - F.col("t")).alias("off"), F.lit(k).alias("seed")) for k in range(SEEDS))))["seed"]
    seeds = tried.select(F.col("source").alias("__s"), best.alias("seed"))
    return aims.join(seeds, aims["source"].eqNullSafe(seeds["__s"]), "left").drop("__s")


def _with_plan(rows: DataFrame, per_source: DataFrame) -> DataFrame:
    """Each row with its source's plan; broadcast only while the plan is known to be small."""
    side = per_source.withColumnRenamed("source", "__source")
    small = len(side.select("__source").take(BROADCAST_SOURCES + 1)) <= BROADCAST_SOURCES
    side = F.broadcast(side) if small else side.hint("merge")
    return rows.join(side, rows["source"].eqNullSafe(F.col("__source")), "left").drop("__source")


def measure(docs: DataFrame) -> DataFrame:
    """doc_id, source, size, read once from the texts and kept."""
    return Scratch(docs.sparkSession, "sizes").keep(docs.select("doc_id", "source", n_words().alias("size")))


def mix_report(docs: DataFrame, **how) -> DataFrame:
    """Per row of ``docs``: doc_id, size, source_size, target, taken (words taken, repeats counted), copies."""
    sizes = measure(docs)
    best = Scratch(docs.sparkSession, "mix").keep(plan(sizes, **how))
    rows = _with_plan(sizes, best).withColumn("copies", _taken(F.col("seed")))
    return rows.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"), "copies", "source")


def mix(docs: DataFrame, **how) -> DataFrame:
    """The mixed corpus: every row as often as it is taken, columns unchanged; texts are not shuffled."""
    best = Scratch(docs.sparkSession, "mix").keep(plan(measure(docs), **how))
    names = docs.columns
    side = best.select("source", *(F.col(c).alias(c) for c in ("rate", "seed")))
    clash = {c: f"__own_{c}" for c in names if c in ("rate", "seed")}
    rows = docs.withColumnsRenamed(clash)
    drawn = _with_plan(rows, side).withColumn("__n", _taken(F.col("seed"))).drop("rate", "seed")
    out = drawn.where("__n > 0").withColumn("__k", F.explode(F.sequence(F.lit(1), F.col("__n").cast("int")))).drop("__n", "__k")
    return out.withColumnsRenamed({v: k for k, v in clash.items()}).select(*names)


ORACLE = f"""
WITH sizes AS (SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '{WORD}')), 0)::BIGINT AS size FROM documents),
per AS (SELECT source, sum(size)::BIGINT AS source_size FROM sizes GROUP BY source),
ranked AS (
  SELECT source, source_size, 2.0::DOUBLE * source_size AS cap,
         ([5.0::DOUBLE, 2.0::DOUBLE, 1.0::DOUBLE])[((row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 + 1)::INT] AS w,
         1.5::DOUBLE * (sum(source_size) OVER ())::DOUBLE AS budget FROM per),
filled AS (
  SELECT *, cap / w AS fills_at,
         coalesce(sum(cap) OVER (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS full_before,
         sum(w) OVER (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS w_left FROM ranked),
leveled AS (
  SELECT *, max(CASE WHEN (budget - full_before) / w_left <= fills_at THEN (budget - full_before) / w_left END) OVER () AS level FROM filled),
aims AS (
  SELECT source, source_size, least(cap, w * coalesce(level, fills_at)) AS target,
         CASE WHEN source_size = 0 THEN 0 ELSE least(cap, w * coalesce(level, fills_at)) / source_size END AS rate FROM leveled),
tried AS (
  SELECT a.source, k.seed, abs(sum(d.size * (floor(a.rate) + CASE WHEN
           ('0x' || substr(md5(k.seed || ':' || d.doc_id), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE < a.rate - floor(a.rate) THEN 1 ELSE 0 END)) - any_value(a.target)) AS off
  FROM sizes d JOIN aims a ON d.source IS NOT DISTINCT FROM a.source CROSS JOIN range({SEEDS}) k(seed) GROUP BY a.source, k.seed),
best AS (SELECT source, arg_min(seed, (off, seed)) AS seed FROM tried GROUP BY source)
SELECT d.doc_id, d.size, a.source_size, a.target,
       (d.size * (floor(a.rate) + CASE WHEN ('0x' || substr(md5(b.seed || ':' || d.doc_id), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE
            < a.rate - floor(a.rate) THEN 1 ELSE 0 END))::BIGINT AS taken
FROM sizes d JOIN aims a ON d.source IS NOT DISTINCT FROM a.source JOIN best b ON d.source IS NOT DISTINCT FROM b.source
"""
