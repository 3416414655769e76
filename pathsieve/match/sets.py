"""Matching as set operations: automata of all queries advance over all documents by joins.

A node is a row (doc_id, pre, fin, level, tag, attrs, text, label_path); a descendant's ``pre`` lies strictly between
the ancestor's ``pre`` and ``fin``. Live instances (document, query, step, node) enter by a broadcast join of nodes
with the live lists, and step k becomes step k + 1 by an equality join on (document, next name) with the interval and
level as residual condition; duplicates are dropped per round, so repeated names can't multiply. Everything after
the first shuffle by document stays in its partitioning.

A balanced start tests its prefix on the node's label path at once (a pattern), or by walking up to the ancestors
where a step of the prefix has a filter. Nested paths are settled before their owner moves, deepest first.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve.index.build import StepIndex
from pathsieve.paths.steps import LEAF, Automaton
from pathsieve.scratch import Scratch
from pathsieve.sizes import chunks, side

NODE = ["doc_id", "pre", "fin", "level", "tag", "attrs", "text", "label_path"]
_VALUE = "(CASE l.kind WHEN 'attr' THEN attrs[l.name] ELSE text END)"
_COMPARED = " ".join(
    f"WHEN l.op = '{op}' THEN CASE WHEN l.num IS NOT NULL THEN try_cast({_VALUE} AS double) {sql} l.num ELSE {_VALUE} {sql} l.value END"
    for op, sql in (("=", "="), ("!=", "<>"), ("<", "<"), ("<=", "<="), (">", ">"), (">=", ">="))
)
#: The truth of a step's filters for a node that has attrs, text and ``sat`` (the branches that hold there).
FILTERS = (
    "(size(dnf) = 0 OR exists(dnf, c -> forall(c, l -> coalesce(CASE WHEN l.kind = 'branch' THEN array_contains(sat, l.branch) "
    f"WHEN l.op = 'exists' THEN {_VALUE} IS NOT NULL AND {_VALUE} <> '' OR (l.kind = 'attr' AND {_VALUE} IS NOT NULL) "
    f"WHEN l.op = 'contains' THEN contains({_VALUE}, l.value) WHEN l.op = 'starts' THEN startswith({_VALUE}, l.value) {_COMPARED} END, false) <> l.neg)))"
)
STEP_ROW = (
    "query_id long, branch int, seq int, tag string, min_gap int, gap_open boolean, is_final boolean, prefix_regex string, "
    f"dnf array<array<{LEAF}>>, has_branch boolean"
)


class SetMatcher:
    def __init__(self, nodes: DataFrame, index: StepIndex, nested: str = "contextual", prefix: str = "pattern", stop_on_match: bool = False):
        if nested not in ("contextual", "doc") or prefix not in ("pattern", "join"):
            raise ValueError((nested, prefix))
        self.index, self.nested, self.prefix, self.stop_on_match = index, nested, prefix, stop_on_match
        self.spark = index.spark
        wanted = {s.tag for a in index.automata.values() for s in a.steps}
        used = any(s.filtered for a in index.automata.values() for s in a.steps)
        kept = nodes if "*" in wanted else nodes.where(F.col("tag").isin(*sorted(wanted))) if len(wanted) <= 500 else nodes
        empty = {"attrs": F.lit(None).cast("map<string,string>"), "text": F.lit(None).cast("string")}
        columns = [c if used or c not in empty else empty[c].alias(c) for c in NODE]
        #: Nodes are read in every round and instances twice (those that end, those that go on), so both are tables.
        self.scratch = Scratch(self.spark, "instances")
        self.nodes, self.used = self.scratch.keep(kept.select(*columns)), used
        self.satisfied: DataFrame | None = None

    def steps(self, rows: list[tuple]) -> DataFrame:
        """A step table for a join on query and state: broadcast within the bound on bytes, else merged."""
        return side(self.spark, rows, STEP_ROW)

    @staticmethod
    def row(a: Automaton, s, regex: str | None = None) -> tuple:
        return (a.query_id, a.branch, s.seq, s.tag, s.min_gap, s.gap_open, s.is_final, regex, [[tuple(x) for x in c] for c in s.dnf], bool(s.branches))

    def keyed(self, star: bool) -> DataFrame:
        """Nodes with the name to be looked up: their own, and ``*`` where a step waits for any element."""
        own = self.nodes.withColumn("key", F.col("tag"))
        return own.unionByName(self.nodes.withColumn("key", F.lit("*"))) if star else own

    def holds(self, met: DataFrame) -> DataFrame:
        """``met`` (nodes x steps) where the steps' filters hold."""
        if not self.used:
            return met
        if self.satisfied is None:
            return met.withColumn("sat", F.lit(None).cast("array<int>")).where(FILTERS).drop("sat")
        plain = met.where("NOT has_branch").withColumn("sat", F.lit(None).cast("array<int>"))
        keys = ["doc_id", "query_id"] + (["pre"] if self.nested == "contextual" else [])
        asked = met.where("has_branch").join(self.satisfied, keys, "left")
        return plain.unionByName(asked).where(FILTERS).drop("sat")

    def enter(self, rows: list[tuple], restrict: DataFrame | None = None) -> DataFrame:
        """Instances at the steps given, for main automata and absolute branches: name, filters, prefix.

        The join is on an element's name, of which there are few and some are in every document, so nodes are never
        shuffled by it: steps beyond the bound are broadcast chunk by chunk and the node table is read once for each.
        """
        nodes, met = self.keyed(any(r[3] == "*" for r in rows)), None
        for part in chunks(rows):
            steps = F.broadcast(self.spark.createDataFrame(part, STEP_ROW)).withColumnRenamed("tag", "key")
            found = nodes.join(steps, "key")
            met = found if met is None else met.unionByName(found)
        if restrict is not None:
            met = met.join(restrict.select("doc_id", "query_id"), ["doc_id", "query_id"], "left_semi")
        at_start = F.when(F.col("seq") == 1, _first_level()).when(F.col("prefix_regex").isNotNull(), F.expr("label_path RLIKE prefix_regex"))
        met = met.where(at_start.otherwise(True))
        return self.holds(met)

    def move(self, live: DataFrame, rows: list[tuple], up: bool = False, extra: list[str] | None = None, steps: DataFrame | None = None) -> DataFrame:
        """Instances one step further: to a descendant that the next step accepts, or up to an ancestor.

        ``live`` has doc_id, query_id, branch, pre, fin, level and ``seq`` of the step to go to, with that step's gap in
        ``need_gap`` and ``need_open`` when going up (the gap belongs to the step that is left).
        """
        extra = extra or []
        steps = (self.steps(rows) if steps is None else steps).withColumnRenamed("tag", "key")
        at = live.select(
            "doc_id", "query_id", "branch", "seq", *extra, F.col("pre").alias("from_pre"), F.col("fin").alias("from_fin"), F.col("level").alias("from_level"),
            *(["need_gap", "need_open"] if up else []))
        at = at.join(steps, ["query_id", "branch", "seq"])
        there = self.keyed(any(r[3] == "*" for r in rows))
        gap = F.col("from_level") - F.col("level") if up else F.col("level") - F.col("from_level")
        least, is_open = (F.col("need_gap"), F.col("need_open")) if up else (F.col("min_gap"), F.col("gap_open"))
        inside = (F.col("pre") < F.col("from_pre")) & (F.col("from_pre") < F.col("fin")) if up else (F.col("from_pre") < F.col("pre")) & (F.col("pre") < F.col("from_fin"))
        met = at.join(there, ["doc_id", "key"]).where(inside & F.when(is_open, gap >= least).otherwise(gap == least))
        return self.holds(met)

    @staticmethod
    def instances(met: DataFrame, extra: list[str] | None = None) -> DataFrame:
        return met.select("doc_id", "query_id", "branch", "seq", "is_final", "pre", "fin", "level", *(extra or [])).distinct()

    def run(self, automata: list[Automaton], live: DataFrame, extra: list[str] | None = None, first: int = 1) -> DataFrame:
        """Advance until no step is left; (doc_id, query_id, branch, extra) that reached a final step."""
        extra = extra or []
        out = ["doc_id", "query_id", "branch", *extra]
        live = self.scratch.keep(live)
        done = live.where("is_final").select(*out)
        longest = max((len(a.steps) for a in automata), default=0)
        rows = [self.row(a, s) for a in automata for s in a.steps[1:]]
        steps = self.steps(rows) if rows else None
        for _ in range(first + 1, longest + 1):
            going = live.where("NOT is_final")
            if self.stop_on_match:
                going = going.join(done.distinct(), out, "left_anti")
            live = self.scratch.keep(self.instances(self.move(going.withColumn("seq", F.col("seq") + 1), rows, extra=extra, steps=steps), extra))
            done = done.unionByName(live.where("is_final").select(*out))
        return done.distinct()

    def settle_branches(self) -> None:
        """``satisfied``: which branches hold at which node (or in which document), deepest first."""
        branches = [a for (_, b), a in sorted(self.index.automata.items()) if b]
        for depth in sorted({a.depth for a in branches}, reverse=True):
            found = []
            if fixed := [a for a in branches if a.depth == depth and a.absolute and a.steps]:
                live = self.instances(self.enter([self.row(a, a.steps[0]) for a in fixed]))
                whole = self.run(fixed, live).select("doc_id", "query_id", "branch")
                owners = side(self.spark, [(a.query_id, a.branch, self._owner(a).tag) for a in fixed], "query_id long, branch int, key string")
                places = self.keyed(any(self._owner(a).tag == "*" for a in fixed)).select("doc_id", "pre", "key")
                found.append(whole.join(owners, ["query_id", "branch"]).join(places, ["doc_id", "key"]).select("doc_id", "pre", "query_id", "branch"))
            if loose := [a for a in branches if a.depth == depth and not a.absolute]:
                places, start = self.keyed(any(self._owner(a).tag == "*" for a in loose)), None
                for part in chunks([(a.query_id, a.branch, self._owner(a).tag) for a in loose]):
                    some = places.join(F.broadcast(self.spark.createDataFrame(part, "query_id long, branch int, key string")), "key")
                    start = some if start is None else start.unionByName(some)
                start = start.select("doc_id", "query_id", "branch", "pre", "fin", "level", F.col("pre").alias("context"), F.lit(1).alias("seq"))
                live = self.instances(self.move(start, [self.row(a, a.steps[0]) for a in loose], extra=["context"]), ["context"])
                found.append(self.run(loose, live, ["context"]).select("doc_id", F.col("context").alias("pre"), "query_id", "branch"))
            union = found[0]
            for more in found[1:]:
                union = union.unionByName(more)
            if self.satisfied is not None:
                union = union.unionByName(self.satisfied.select("doc_id", *(["pre"] if self.nested == "contextual" else [F.lit(-1).alias("pre")]), "query_id", F.explode("sat").alias("branch")))
            keys = ["doc_id", "query_id"] + (["pre"] if self.nested == "contextual" else [])
            self.satisfied = self.scratch.keep(union.groupBy(*keys).agg(F.collect_set("branch").alias("sat")))

    def _owner(self, a: Automaton):
        branch, seq = a.owner
        return self.index.automata[a.query_id, branch].steps[seq - 1]

    def matches(self, restrict: DataFrame | None = None) -> DataFrame:
        """(doc_id, query_id), each once."""
        if any(b for _, b in self.index.automata):
            self.settle_branches()
        mains = [a for a in self.index.mains if a.steps]
        starts = self.index.starts
        by_pattern = [a for a in mains if self.prefix == "pattern" and not any(s.filtered for s in a.steps[: starts[a.query_id] - 1])]
        fast = {a.query_id for a in by_pattern}
        by_walk = [a for a in mains if a.query_id not in fast]
        found = []
        regexes = {q: r for _, q, seq, _, _, r, _ in self.index.entries(True) if seq > 1}
        if by_pattern:
            rows = [self.row(a, a.steps[starts[a.query_id] - 1], regexes.get(a.query_id)) for a in by_pattern]
            found.append(self.run(by_pattern, self.instances(self.enter(rows, restrict))).select("doc_id", "query_id"))
        if by_walk:
            rows = [self.row(a, a.steps[starts[a.query_id] - 1]) for a in by_walk]
            met = self.enter(rows, restrict).select("doc_id", "query_id", "branch", "seq", "is_final", "pre", "fin", "level", "min_gap", "gap_open")
            pivots = self._walk_up(by_walk, met)
            found.append(self.run(by_walk, pivots).select("doc_id", "query_id"))
        if shallow := [(a.query_id, a.least_depth) for a in self.index.mains if not a.steps]:
            found.append(deep_enough(self.spark, self.nodes, shallow))
        if not found:
            return self.spark.createDataFrame([], "doc_id long, query_id long")
        out = found[0]
        for more in found[1:]:
            out = out.unionByName(more)
        return out.distinct()

    def _walk_up(self, automata: list[Automaton], met: DataFrame) -> DataFrame:
        """Pivot instances whose prefix lies on their ancestors, filters of the prefix included."""
        keep = ["p_pre", "p_fin", "p_level", "p_seq", "p_final"]
        now = met.select(
            "doc_id", "query_id", "branch", "seq", "pre", "fin", "level", "min_gap", "gap_open", F.col("pre").alias("p_pre"), F.col("fin").alias("p_fin"),
            F.col("level").alias("p_level"), F.col("seq").alias("p_seq"), F.col("is_final").alias("p_final"))
        now = self.scratch.keep(now)
        done = now.where("seq = 1").where(_first_level())
        rows = [self.row(a, s) for a in automata for s in a.steps[: self.index.starts[a.query_id] - 1]]
        for _ in range(max((self.index.starts[a.query_id] for a in automata), default=1) - 1):
            up = now.where("seq > 1").withColumn("seq", F.col("seq") - 1).withColumn("need_gap", F.col("min_gap")).withColumn("need_open", F.col("gap_open"))
            now = self.move(up.drop("min_gap", "gap_open"), rows, up=True, extra=keep).select(
                "doc_id", "query_id", "branch", "seq", "pre", "fin", "level", "min_gap", "gap_open", *keep).distinct()
            now = self.scratch.keep(now)
            done = done.unionByName(now.where("seq = 1").where(_first_level()).select(*done.columns))
        return done.select(
            "doc_id", "query_id", "branch", F.col("p_seq").alias("seq"), F.col("p_final").alias("is_final"), F.col("p_pre").alias("pre"),
            F.col("p_fin").alias("fin"), F.col("p_level").alias("level")).distinct()


def _first_level() -> F.Column:
    return F.when(F.col("gap_open"), F.col("level") >= F.col("min_gap")).otherwise(F.col("level") == F.col("min_gap"))


def deep_enough(spark, nodes: DataFrame, shallow: list[tuple[int, int]]) -> DataFrame:
    """Paths of wildcards only: documents that are deep enough. A document meets each depth up to its own, by equality."""
    by_depth: dict[int, list[int]] = {}
    for query_id, least in shallow:
        by_depth.setdefault(least, []).append(query_id)
    depths = nodes.groupBy("doc_id").agg(F.max("level").alias("depth"))
    reached = depths.select("doc_id", F.explode(F.sequence(F.lit(1), "depth")).alias("least"))
    met = reached.join(side(spark, sorted(by_depth.items()), "least int, ids array<long>"), "least")
    return met.select("doc_id", F.explode("ids").alias("query_id"))
