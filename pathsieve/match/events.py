"""The event-driven form: one document at a time, automata moving on open and close events, exact counters.

An open event looks its name up among the live entries (those of the index and those promoted since), checks level
and filters, and promotes; the close event takes back what the element promoted. A promoted entry is visible only
inside the element that promoted it. Filters with nested paths let the automaton go on with a mark; marks are judged
when the document has ended. Documents are gathered into arrays of nodes (``as_documents``), so a map task reads an
Arrow batch, holds one document at a time and shuffles nothing.
"""

from __future__ import annotations

import gc
import time
from collections import defaultdict
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve.index.build import StepIndex, split
from pathsieve.match.screen import choose_keys
from pathsieve.paths.steps import Step
from pathsieve.session import ship

COUNTERS = ("touched", "entered", "screened_in", "step_checks", "promotions", "prefix_checks", "prefix_failures")
#: Prefix verdicts a worker remembers; a full memory is emptied.
REMEMBERED = 2_000_000
#: Queries of one broadcast index; larger sets are matched shard by shard.
SHARD_QUERIES = 250_000
_COUNTS = ", ".join(f"{c} long" for c in COUNTERS)
OUT = f"doc_id long, matched array<long>, micros long, {_COUNTS}"
COMPARED = f"doc_id long, variant string, matched long, micros long, {_COUNTS}"
#: An entry's place for the prefix: none to check, or one with filters that has to be laid over the open elements.
NO_PREFIX, WALKED = -1, -2


def as_documents(nodes: DataFrame) -> DataFrame:
    """doc_id, nodes: one row per document, its nodes in order."""
    one = F.struct("pre", "fin", "level", "tag", "attrs", "text")
    return nodes.groupBy("doc_id").agg(F.sort_array(F.collect_list(one) if "map" not in dict(nodes.dtypes)["attrs"] else F.collect_list(
        F.struct("pre", "fin", "level", "tag", F.map_entries("attrs").alias("attrs"), "text"))).alias("nodes"))


def decoded(nodes: pa.ListArray) -> Iterator[list[tuple]]:
    """The documents of an Arrow column as lists of (pre, fin, level, tag, attrs, text); fields are read column by column."""
    each, at = nodes.values, nodes.offsets.to_pylist()
    cols = {f.name: each.field(i).to_pylist() for i, f in enumerate(each.type)}
    attrs = [{a["key"]: a["value"] for a in x} if x else {} for x in cols["attrs"]]
    rows = list(zip(cols["pre"], cols["fin"], cols["level"], cols["tag"], attrs, cols["text"]))
    for lo, hi in zip(at, at[1:]):
        yield rows[lo:hi]


def _number(x: str | None) -> float | None:
    try:
        return float(x)
    except (TypeError, ValueError):
        return None


def _test(kind, name, op, value, num, node) -> bool:
    got = node[4].get(name) if kind == "attr" else node[5]
    if op == "exists":
        return got is not None and (kind == "attr" or got != "")
    if got is None:
        return False
    if op in ("contains", "starts"):
        return value in got if op == "contains" else got.startswith(value)
    a, b = (_number(got), num) if num is not None else (got, value)
    if a is None:
        return False
    return {"=": a == b, "!=": a != b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b}[op]


def lies_on(shape: tuple, names: list[str]) -> bool:
    """Whether steps (tag, least gap, is open) can be laid over the open names, the last step on the innermost."""
    ends = {len(names)} if shape[-1][0] in ("*", names[-1]) else set()
    for k in range(len(shape) - 1, 0, -1):
        _, gap, is_open = shape[k]
        above = shape[k - 1][0]
        ends = {d for e in ends for d in (range(e - gap, 0, -1) if is_open else (e - gap,)) if d >= 1 and above in ("*", names[d - 1])}
    _, gap, is_open = shape[0]
    return any(e >= gap if is_open else e == gap for e in ends)


class Engine:
    """The compiled index of one Python worker.

    An entry is (query, steps, state, level it needs or -1, least level, prefix, marks). Queries with the same steps up
    to the pivot share one prefix, which is tested once per way of open names.
    """

    def __init__(self, index_parts: dict, screen: bool, nested: str):
        self.automata, self.starts = index_parts["automata"], index_parts["starts"]
        self.nested, self.screen = nested, screen
        self.live: dict[str, list[tuple]] = defaultdict(list)
        self.shapes: list[tuple] = []
        self.fits: dict[str, dict[int, bool]] = {}
        self.remembered = 0
        self.shallow, self.start_entry = [], {}
        #: Queries whose start is bound to a level; all others enter wherever they are touched.
        self.bound: set[int] = set()
        known: dict[tuple, int] = {}
        for (query, branch), a in sorted(self.automata.items()):
            if branch:
                continue
            if not a.steps:
                self.shallow.append((query, a.least_depth))
                continue
            at = self.starts[query] - 1
            s = a.steps[at]
            prefix = NO_PREFIX
            if at:
                shape = tuple((x.tag, x.min_gap, x.gap_open) for x in a.steps[: at + 1])
                prefix = WALKED if any(x.dnf for x in a.steps[:at]) else known.setdefault(shape, len(known))
                if prefix == len(self.shapes):
                    self.shapes.append(shape)
            exact, least = s.min_gap if at == 0 and not s.gap_open else -1, s.min_gap if at == 0 else 0
            if exact >= 0 or least > 1:
                self.bound.add(query)
            entry = (query, a.steps, at, exact, least, prefix, ())
            self.live[s.tag].append(entry)
            self.start_entry[query] = (s.tag, entry)
        self.free = {t: sum(e[0] not in self.bound for e in entries) for t, entries in self.live.items()}
        grouped: dict[str, dict[frozenset, list[int]]] = defaultdict(dict)
        self.unkeyed = []
        for query, key, names in index_parts["keys"]:
            if key is None:
                self.unkeyed.append(query)
            else:
                grouped[key].setdefault(frozenset(names), []).append(query)
        self.keys = {key: list(groups.items()) for key, groups in grouped.items()}

    def screened(self, tags: set[str]) -> set[int]:
        alive = set(self.unkeyed)
        for t in tags:
            for names, queries in self.keys.get(t, ()):
                if names <= tags:
                    alive.update(queries)
        return alive

    # -- filters ---------------------------------------------------------------------------------------------

    def judge(self, query: int, step: Step, i: int, doc: list, memo: dict):
        """True or False where plain tests decide, else None: the filter has to wait for the document's end."""
        unsure = not step.dnf
        if unsure:
            return True
        unknown = False
        for conj in step.dnf:
            state = True
            for kind, name, op, value, num, branch, neg in conj:
                if kind == "branch":
                    state = None if state else state
                elif _test(kind, name, op, value, num, doc[i]) == neg:
                    state = False
                    break
            if state:
                return True
            unknown |= state is None
        return None if unknown else False

    def settled(self, query: int, step: Step, i: int, doc: list, memo: dict) -> bool:
        """The filter's truth once the whole document is known."""
        for conj in step.dnf:
            if all(
                (self.branch_holds(query, branch, i, doc, memo) if kind == "branch" else _test(kind, name, op, value, num, doc[i])) != neg
                for kind, name, op, value, num, branch, neg in conj
            ):
                return True
        return False

    def branch_holds(self, query: int, branch: int, i: int, doc: list, memo: dict) -> bool:
        a = self.automata[query, branch]
        whole = a.absolute or self.nested == "doc"
        key = (query, branch, -1 if whole else i)
        if key not in memo:
            if a.absolute:
                memo[key] = any(self._fits(query, a.steps, 0, j, 0, doc, memo) for j in range(len(doc)))
            else:
                owner = self.automata[query, a.owner[0]].steps[a.owner[1] - 1]
                places = [c for c in range(len(doc)) if owner.tag in ("*", doc[c][3])] if whole else [i]
                memo[key] = any(self._fits(query, a.steps, 0, j, doc[c][2], doc, memo) for c in places for j in range(c + 1, len(doc)) if doc[j][0] < doc[c][1])
        return memo[key]

    def _fits(self, query: int, steps: list, k: int, j: int, level: int, doc: list, memo: dict) -> bool:
        s, node = steps[k], doc[j]
        gap = node[2] - level
        if s.tag not in ("*", node[3]) or (gap < s.min_gap if s.gap_open else gap != s.min_gap):
            return False
        if s.dnf and not self.settled(query, s, j, doc, memo):
            return False
        return k + 1 == len(steps) or any(self._fits(query, steps, k + 1, x, node[2], doc, memo) for x in range(j + 1, len(doc)) if doc[x][0] < node[1])

    # -- the run ---------------------------------------------------------------------------------------------

    def prefix_marks(self, query: int, steps: list, upto: int, stack: list[int], doc: list):
        """All ways to lay steps 0..upto-1 over the open elements, as sets of marks; none if there is no way."""
        ways = []

        def lay(k: int, at: int, marks: tuple) -> None:
            # step k has been laid at depth at (1 = root); lay step k - 1 above it
            s = steps[k]
            if k == 0:
                if at >= s.min_gap if s.gap_open else at == s.min_gap:
                    ways.append(marks)
                return
            up = steps[k - 1]
            depths = range(at - s.min_gap, 0, -1) if s.gap_open else (at - s.min_gap,)
            for d in depths:
                if d < 1 or up.tag not in ("*", doc[stack[d - 1]][3]):
                    continue
                ok = self.judge(query, up, stack[d - 1], doc, {})
                if ok is not False:
                    lay(k - 1, d, marks if ok else (*marks, (query, k - 1, stack[d - 1])))

        lay(upto, len(stack), ())
        return ways

    def run(self, doc: list) -> tuple[set[int], dict[str, int]]:
        """``doc``: nodes (pre, fin, level, tag, attrs dict, text) in order."""
        matched: set[int] = set()
        pending: list[tuple[int, tuple]] = []
        leveled: set[int] = set()
        checks = promotions = prefix_checks = prefix_failures = 0
        live, alive = self.live, ()
        tags = {x[3] for x in doc}
        if self.screen:
            alive = self.screened(tags)
            live = defaultdict(list)
            for q in alive:
                if q in self.start_entry:
                    tag, entry = self.start_entry[q]
                    live[tag].append(entry)
        grown: dict[str, dict] = defaultdict(dict)
        stack: list[int] = []
        names: list[str] = []
        undo: list[dict] = []
        for i, node in enumerate(doc):
            while stack and doc[stack[-1]][1] <= node[0]:
                stack.pop()
                for tag, key in undo.pop():
                    del grown[tag][key]
            stack.append(i)
            del names[len(stack) - 1 :]
            tag = node[3]
            names.append(tag)
            level, verdicts = node[2], None
            mine: dict = {}
            for entries in (live.get(tag), live.get("*"), grown[tag].values() if tag in grown else None, grown["*"].values() if "*" in grown else None):
                if not entries:
                    continue
                checks += len(entries)
                for query, steps, k, exact, least, prefix, marks in entries:
                    if exact >= 0:
                        if level != exact:
                            continue
                        leveled.add(query)
                    elif least > 1:
                        if level < least:
                            continue
                        leveled.add(query)
                    s = steps[k]
                    ok = True if not s.dnf else self.judge(query, s, i, doc, {})
                    if ok is False:
                        continue
                    ways = (marks,)
                    if prefix != NO_PREFIX:
                        prefix_checks += 1
                        if prefix != WALKED:
                            if verdicts is None:
                                verdicts = self._verdicts(names)
                            fits = verdicts.get(prefix)
                            if fits is None:
                                fits = verdicts[prefix] = lies_on(self.shapes[prefix], names)
                                self.remembered += 1
                            if not fits:
                                prefix_failures += 1
                                continue
                        else:
                            ways = self.prefix_marks(query, steps, k, stack, doc)
                            if not ways:
                                prefix_failures += 1
                                continue
                    if ok is None:
                        ways = [(*w, (query, k, i)) for w in ways]
                    for w in ways:
                        if k + 1 == len(steps):
                            if w:
                                pending.append((query, w))
                            else:
                                matched.add(query)
                        else:
                            nxt = steps[k + 1]
                            key = (query, k + 1, i, w)
                            mine[nxt.tag, key] = (query, steps, k + 1, -1 if nxt.gap_open else level + nxt.min_gap, level + nxt.min_gap, NO_PREFIX, w)
            for (name, key), entry in mine.items():  # what an element promotes is seen inside it only
                grown[name][key] = entry
            promotions += len(mine)
            undo.append(mine)
        memo: dict = {}
        for query, marks in pending:
            if query not in matched and all(self.settled(q, self.automata[q, 0].steps[k], i, doc, memo) for q, k, i in marks):
                matched.add(query)
        depth = max((x[2] for x in doc), default=0)
        matched.update(q for q, least in self.shallow if depth >= least)
        seen = [t for t in (*tags, "*") if t in live] if doc else []
        touched = sum(len(live[t]) for t in seen)
        free = sum(e[0] not in self.bound for t in seen for e in live[t]) if self.screen else sum(self.free[t] for t in seen)
        counts = (touched, free + len(leveled & self.bound), len(alive), checks, promotions, prefix_checks, prefix_failures)
        return matched, dict(zip(COUNTERS, counts))

    def _verdicts(self, names: list[str]) -> dict[int, bool]:
        """What is known of the prefixes under these open names."""
        if self.remembered >= REMEMBERED:
            self.fits.clear()
            self.remembered = 0
        return self.fits.setdefault("/".join(names) if None not in names else "/".join(n or "" for n in names), {})


def index_parts(index: StepIndex) -> dict:
    return {"automata": dict(index.automata), "starts": dict(index.starts), "keys": choose_keys(index)}


def _mapped(docs: DataFrame, out: str, names: list[str], rows_of) -> DataFrame:
    """A map over documents: ``rows_of`` gives output rows behind the id, a list per document."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        judge = rows_of()
        gc.freeze()  # the index stays as it is: the collector need not walk it for every document
        for batch in batches:
            made = [(doc_id, *row) for doc_id, doc in zip(batch.column(0).to_pylist(), decoded(batch.column(1))) for row in judge(doc)]
            kinds = [pa.list_(pa.int64()) if "array" in t else pa.string() if "string" in t else pa.int64() for t in out.split(", ")]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in made], kind) for i, kind in enumerate(kinds)], names)

    return docs.select("doc_id", "nodes").mapInArrow(run, out)


def _timed(engine: Engine, doc: list) -> tuple[set[int], int, dict[str, int]]:
    began = time.perf_counter()
    matched, n = engine.run(doc)
    return matched, int((time.perf_counter() - began) * 1e6), n


def filter_docs(nodes: DataFrame, index: StepIndex, screen: bool = False, nested: str = "contextual", shard: int = SHARD_QUERIES) -> DataFrame:
    """Per document: doc_id, matched (sorted query ids), micros (time spent in matching) and the counters.

    ``nodes`` may be nodes or the result of ``as_documents``. An index of more than ``shard`` queries is broadcast in shards
    that are matched one after another, so that a worker holds one of them: there is a row per document and shard then.
    """
    docs = nodes if "nodes" in nodes.columns else as_documents(nodes)
    context, out = docs.sparkSession.sparkContext, None
    for part in split(index, shard):
        sent = context.broadcast(index_parts(part))

        def rows_of(sent=sent):
            engine = Engine(sent.value, screen, nested)

            def judge(doc):
                matched, micros, n = _timed(engine, doc)
                return [(sorted(matched), micros, *n.values())]

            return judge

        got = _mapped(docs, OUT, ["doc_id", "matched", "micros", *COUNTERS], rows_of)
        out = got if out is None else out.unionByName(got)
    return out


def compare(docs: DataFrame, variants: dict[str, tuple[StepIndex, bool]], nested: str = "contextual") -> DataFrame:
    """Per document and variant (index, screened): number of matches, micros and the counters; documents are decoded once."""
    docs = docs if "nodes" in docs.columns else as_documents(docs)
    shared: dict[int, dict] = {}
    for index, _ in variants.values():
        shared.setdefault(id(index), index_parts(index))
    sent = docs.sparkSession.sparkContext.broadcast((shared, {name: (id(index), screened) for name, (index, screened) in variants.items()}))

    def rows_of():
        parts, wanted = sent.value
        engines = {name: Engine(parts[k], screened, nested) for name, (k, screened) in wanted.items()}

        def judge(doc):
            out = []
            for name, engine in engines.items():
                matched, micros, n = _timed(engine, doc)
                out.append((name, len(matched), micros, *n.values()))
            return out

        return judge

    return _mapped(docs, COMPARED, ["doc_id", "variant", "matched", "micros", *COUNTERS], rows_of)
