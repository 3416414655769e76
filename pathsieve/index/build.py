"""The step index: for every element name a live list (where automata start) and a parked list (states to come).

The start of an automaton is its first step, or the pivot: walking through the queries in id order, the step
whose name has the shortest live list so far. The greedy choice depends on all choices before it, so it is a fold
over the queries' metadata on the driver; ``choose_pivots_batched`` freezes the list lengths for a batch and lets
Spark choose for a whole batch at once, for indexes too large for one machine.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathsieve.paths.steps import Automaton, compile_query, prefix_regex
from pathsieve.scratch import Scratch
from pathsieve.sizes import side

ENTRY_SCHEMA = "tag string, query_id long, seq int, min_gap int, gap_open boolean, prefix_regex string, is_final boolean"


@dataclass
class StepIndex:
    """Automata by (query, branch), the start step of every main automaton, and the live list lengths."""

    spark: SparkSession
    start: str
    wildcards: str
    automata: dict[tuple[int, int], Automaton] = field(default_factory=dict)
    starts: dict[int, int] = field(default_factory=dict)
    lengths: dict[str, int] = field(default_factory=dict)
    paths: dict[int, str] = field(default_factory=dict)

    @property
    def mains(self) -> list[Automaton]:
        return [a for (_, branch), a in sorted(self.automata.items()) if branch == 0]

    def entries(self, live: bool) -> list[tuple]:
        """ENTRY_SCHEMA rows of the live or of the parked lists (steps before a pivot are its prefix, on no list)."""
        out = []
        for a in self.mains:
            at = self.starts.get(a.query_id, 0)
            for s in a.steps:
                if s.seq == at if live else s.seq > at:
                    out.append((s.tag, a.query_id, s.seq, s.min_gap, s.gap_open, prefix_regex(a.steps, s.seq) if live else None, s.is_final))
        return out

    def table(self, live: bool = True) -> DataFrame:
        return self.spark.createDataFrame(self.entries(live), ENTRY_SCHEMA)

    def lists(self) -> DataFrame:
        """tag, live, parked: the two lists of every name as arrays of (query_id, seq), sorted."""
        both = self.table(True).select("tag", "query_id", "seq", F.lit(True).alias("is_live")).unionByName(
            self.table(False).select("tag", "query_id", "seq", F.lit(False).alias("is_live")))
        pick = lambda on: F.array_sort(F.collect_list(F.when(F.col("is_live") == on, F.struct("query_id", "seq"))))
        return both.groupBy("tag").agg(pick(True).alias("live"), pick(False).alias("parked"))


def _pick(a: Automaton, start: str, lengths: dict[str, int]) -> int:
    if not a.steps:
        return 0
    if start == "first":
        return 1
    best, seen = None, set()
    for s in a.steps:
        if s.tag in seen:
            continue
        seen.add(s.tag)
        key = (s.tag == "*", lengths.get(s.tag, 0), s.seq)  # a wildcard step is the last resort: every element meets it
        best = min(best, key) if best else key
    return best[2]


def build(spark: SparkSession, queries, start: str = "first", wildcards: str = "exact") -> StepIndex:
    """``queries``: pairs (query_id, path), or a DataFrame of them (collected: queries are metadata)."""
    if start not in ("first", "balanced"):
        raise ValueError(start)
    return add(StepIndex(spark, start, wildcards), queries)


def add(index: StepIndex, queries) -> StepIndex:
    """A new index with the queries added in id order; those already there keep their place."""
    if isinstance(queries, DataFrame):
        queries = [(r["query_id"], r["path"]) for r in queries.select("query_id", "path").collect()]
    out = replace(index, automata=dict(index.automata), starts=dict(index.starts), lengths=dict(index.lengths), paths=dict(index.paths))
    for query_id, path in sorted(queries):
        if query_id in out.paths:
            raise ValueError(f"query {query_id} is already there")
        made = compile_query(query_id, path, index.wildcards)
        out.paths[query_id] = path
        for a in made:
            out.automata[query_id, a.branch] = a
        at = out.starts[query_id] = _pick(made[0], index.start, out.lengths)
        if at:
            tag = made[0].steps[at - 1].tag
            out.lengths[tag] = out.lengths.get(tag, 0) + 1
    return out


def remove(index: StepIndex, query_ids) -> StepIndex:
    """A new index without some queries; what stays keeps its start step."""
    gone = set(query_ids)
    out = replace(
        index, automata={k: a for k, a in index.automata.items() if k[0] not in gone},
        starts={k: v for k, v in index.starts.items() if k not in gone}, paths={k: v for k, v in index.paths.items() if k not in gone}, lengths={},
    )
    for a in out.mains:
        if at := out.starts[a.query_id]:
            tag = a.steps[at - 1].tag
            out.lengths[tag] = out.lengths.get(tag, 0) + 1
    return out


def split(index: StepIndex, most: int) -> list[StepIndex]:
    """The index in parts of at most ``most`` queries, by id; starts stay as they were chosen over the whole."""
    ids = sorted(index.paths)
    if len(ids) <= most:
        return [index]
    part_of = {q: i // most for i, q in enumerate(ids)}
    parts = [replace(index, automata={}, starts={}, lengths={}, paths={}) for _ in range(-(-len(ids) // most))]
    for key, a in index.automata.items():
        parts[part_of[key[0]]].automata[key] = a
    for q in ids:
        part, at = parts[part_of[q]], index.starts[q]
        part.paths[q], part.starts[q] = index.paths[q], at
        if at:
            tag = index.automata[q, 0].steps[at - 1].tag
            part.lengths[tag] = part.lengths.get(tag, 0) + 1
    return parts


def choose_pivots_batched(spark: SparkSession, steps: DataFrame, batches: int = 10) -> DataFrame:
    """query_id, seq, tag: pivots when list lengths are frozen for a batch of queries; ``steps`` has query_id, seq and tag.

    Batches are ranges of ids. One aggregation a batch, whose choices are a table in the shared folder; what reaches the
    driver and is carried to the next batch is one count per name, never a row per query.
    """
    scratch = Scratch(spark, "pivots")
    span = steps.agg(F.min("query_id").alias("lo"), F.max("query_id").alias("hi")).first()
    width = max(1, -(-(span.hi - span.lo + 1) // batches)) if span.lo is not None else 1
    placed = steps.where("tag <> '*'").withColumn("batch", F.floor((F.col("query_id") - F.lit(span.lo or 0)) / width))
    lengths: dict[str, int] = {}
    out = spark.createDataFrame([], "query_id long, seq int, tag string")
    for k in range(batches):
        known = side(spark, list(lengths.items()), "tag string, n long")
        ranked = placed.where(F.col("batch") == k).join(known, "tag", "left")
        chosen = ranked.groupBy("query_id").agg(F.min(F.struct(F.coalesce("n", F.lit(0)).alias("n"), "seq", "tag")).alias("p"))
        chosen = scratch.keep(chosen.select("query_id", "p.seq", "p.tag"))
        for r in chosen.groupBy("tag").agg(F.count(F.lit(1)).alias("n")).collect():
            lengths[r["tag"]] = lengths.get(r["tag"], 0) + r["n"]
        out = out.unionByName(chosen)
    return out


def save(index: StepIndex, path: str) -> None:
    """The index as a Parquet table of paths and start steps."""
    rows = [(q, p, index.starts[q], index.start, index.wildcards) for q, p in sorted(index.paths.items())]
    index.spark.createDataFrame(rows, "query_id long, path string, seq int, start string, wildcards string").write.mode("overwrite").parquet(path)


def load(spark: SparkSession, path: str) -> StepIndex:
    rows = spark.read.parquet(path).orderBy("query_id").collect()
    index = StepIndex(spark, rows[0]["start"] if rows else "first", rows[0]["wildcards"] if rows else "exact")
    for r in rows:
        for a in compile_query(r["query_id"], r["path"], index.wildcards):
            index.automata[r["query_id"], a.branch] = a
        index.paths[r["query_id"]], index.starts[r["query_id"]] = r["path"], r["seq"]
        if r["seq"]:
            tag = index.automata[r["query_id"], 0].steps[r["seq"] - 1].tag
            index.lengths[tag] = index.lengths.get(tag, 0) + 1
    return index
