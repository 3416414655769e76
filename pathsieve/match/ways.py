"""Matching by ways: a way is the chain of open names above and at a node, with the outcome of the filters on each of them.

Whether a query without nested paths ends at a node depends on the node's way alone. Documents repeat few ways, so a
worker numbers the ways of an Arrow batch of documents by array operations, has each new way judged once by the engine
asked for, and looks the others up. What is judged is a document again, a chain of nodes; filters have become marks on
its nodes, attributes ``#0``, ``#1`` and so on, which the query's steps ask for instead.

Input is rows (doc_id, nodes). As only ways matter, a document may come in pieces, each beginning with the names that
are open above it: its lines need not be gathered, and what is shuffled is a piece's matches, never a node.

Trees of fixed shape may come as twigs instead, rows (doc_id, w0, w1, ...): each column is one way from the root to a leaf as a
string of names, followed by those ways that are the same in all documents. A column holds few distinct strings, each judged once, and a document's matches are looked up by
array operations. ``tally`` sums documents per query in the worker, so that their matches, which may be most of the
query set, never leave it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve.index.build import StepIndex
from pathsieve.match import events
from pathsieve.match.screen import survivors
from pathsieve.match.sets import SetMatcher
from pathsieve.scratch import Scratch
from pathsieve.session import ship

#: Ways a worker remembers; a full memory is emptied.
REMEMBERED = 1_000_000
#: Cells of the (document, query) table of one slice of a batch.
CELLS = 1 << 25
MARK, NO_NAME, STEP, NEXT = "\x01", "\x00", "\x02", "\x03"
#: Cells that a tally spreads over at a time.
SPREAD = 1 << 19
Judge = Callable[[list[tuple]], "list[int]"]


def simple(index: StepIndex) -> bool:
    """Whether ways decide all its queries: no nested paths."""
    return not any(branch for _, branch in index.automata)


def asks(index: StepIndex) -> frozenset[str]:
    """Attribute names that filters ask for."""
    return frozenset(leaf[1] for a in index.automata.values() for s in a.steps for c in s.dnf for leaf in c if leaf[0] == "attr")


def wanted(index: StepIndex) -> frozenset[str]:
    """Names that steps ask for; a query can't tell any other names apart."""
    return frozenset(s.tag for a in index.automata.values() for s in a.steps) - {"*"}


def marked(index: StepIndex) -> tuple[StepIndex, list[tuple[str, list]]]:
    """The index with each step's filter replaced by a test of a mark, and the (name, filter) behind each mark."""
    tests: list[tuple[str, list]] = []

    def step(s):
        if not s.dnf:
            return s
        if (s.tag, s.dnf) not in tests:
            tests.append((s.tag, s.dnf))
        return replace(s, dnf=[[("attr", f"#{tests.index((s.tag, s.dnf))}", "exists", "", None, -1, False)]])

    return replace(index, automata={k: replace(a, steps=[step(s) for s in a.steps]) for k, a in index.automata.items()}), tests


def _quoted(value: str) -> str:
    return "'" + value.replace("\\", "\\\\").replace("'", "\\'") + "'"


def _leaf_sql(leaf: tuple, attr: Callable[[str], str], text: str) -> str:
    kind, name, op, value, num, _, neg = leaf
    got = attr(name) if kind == "attr" else text
    if op == "exists":
        test = f"{got} IS NOT NULL" if kind == "attr" else f"{got} <> ''"
    elif op in ("contains", "starts"):
        test = f"{'contains' if op == 'contains' else 'startswith'}({got}, {_quoted(value)})"
    else:
        sql = "<>" if op == "!=" else op
        test = f"try_cast({got} AS double) {sql} CAST('{num!r}' AS double)" if num is not None else f"{got} {sql} {_quoted(value)}"
    return f"{'NOT ' if neg else ''}coalesce({test}, false)"


def marks_sql(tests: list[tuple[str, list]], tag: str, attr: Callable[[str], str], text: str) -> str:
    """The marks of a node by SQL: ``tag``, ``attr`` of a name and ``text`` are expressions; a literal name meets its own tests only."""
    flags = []
    for k, (wanted, dnf) in enumerate(tests):
        if wanted != "*" and tag.startswith("'") and tag != _quoted(wanted):
            continue
        holds = " OR ".join("(" + " AND ".join(_leaf_sql(leaf, attr, text) for leaf in c) + ")" for c in dnf)
        flags.append("IF({}({}), '{}', NULL)".format("" if wanted == "*" else f"{tag} = {_quoted(wanted)} AND ", holds, k))
    return f"concat_ws(',', {', '.join(flags)})" if flags else "''"


def twig_sql(chain: list[dict], tests: list[tuple[str, list]], names: frozenset[str] | None = None) -> str:
    """The twig of some nodes, each within the one before, by SQL; with ``names`` all other names become one."""
    parts = []
    for n in chain:
        tag = n["tag"]
        if names is not None:
            tag = "CAST(NULL AS STRING)" if not names else f"IF({tag} IN ({', '.join(map(_quoted, sorted(names)))}), {tag}, NULL)"
        parts.append(f"coalesce({tag}, chr({ord(NO_NAME)}))")
        if tests:
            marks = marks_sql(tests, n["tag"], lambda name, n=n: f"({n['attrs'].get(name, 'CAST(NULL AS STRING)')})", f"({n['text']})")
            parts[-1] = f"concat({parts[-1]}, chr({ord(MARK)}), {marks})"
    return f"concat_ws(chr({ord(STEP)}), {', '.join(parts)})"


def twigs_of(nodes: list[dict], tests: list[tuple[str, list]], names: frozenset[str] | None = None) -> list[str]:
    """The twigs of a tree of fixed shape (``operators.trees.flatten``), each once; those that no column varies go with the first of the others."""
    at, inner, out, fixed = {n["pre"]: n for n in nodes}, {n["parent"] for n in nodes}, [], []
    for n in nodes:
        if n["pre"] not in inner:
            chain = [n]
            while chain[0]["parent"] >= 0:
                chain.insert(0, at[chain[0]["parent"]])
            plain = all(c["tag"].startswith("'") and (not tests or marks_sql(tests, c["tag"], lambda _: "''", "''") == "''") for c in chain)
            (fixed if plain else out).append(twig_sql(chain, tests, names))
    fixed, out = list(dict.fromkeys(fixed)), list(dict.fromkeys(out))
    return [f"concat_ws(chr({ord(NEXT)}), {', '.join([*out[:1], *fixed])})", *out[1:]] if fixed else out


def outlines(docs: DataFrame, tests: list[tuple[str, list]]) -> DataFrame:
    """doc_id, levels, names and, with filters, marks of the nodes in order. Trees that know their filters bring ``marks`` themselves.

    Fields are taken off the array of nodes, which the optimizer turns into arrays of the fields: no node is built.
    """
    columns = ["doc_id", F.col("nodes.level").alias("levels"), F.col("nodes.tag").alias("names")]
    if tests:
        own = "marks" in docs.schema["nodes"].dataType.elementType.names
        computed = marks_sql(tests, "x.tag", lambda name: f"try_element_at(filter(x.attrs, a -> a.key = {_quoted(name)}), 1).value", "x.text")
        columns.append(F.col("nodes.marks").alias("marks") if own else F.expr(f"transform(nodes, x -> {computed})").alias("marks"))
    return docs.select(*columns)


def unmarked(name: str, tests: bool) -> tuple[str | None, dict[str, str]]:
    """An outline's name as a node's name and attributes."""
    name, _, marks = name.rpartition(MARK) if tests else (name, "", "")
    return None if name == NO_NAME else name, {f"#{k}": "" for k in marks.split(",") if k}


def chain(names: tuple[str, ...], tests: bool) -> list[tuple]:
    """A way as a document: nodes (pre, fin, level, tag, attrs, text), each inside the one before."""
    return [(i, len(names), i + 1, *unmarked(name, tests), None) for i, name in enumerate(names)]


class Ways:
    """The ways a worker has met, numbered from 1 (0 is above the root): by the way above and the name, and what ends at each."""

    def __init__(self, ends: Callable[[tuple[str, ...]], set[int]], columns: dict[int, int]):
        self.ends, self.columns = ends, columns
        self.ids: dict[str, int] = {}
        self.shape: tuple = ()
        self._clear()

    def _clear(self) -> None:
        self.names: list[tuple[str, ...]] = [()]
        self.all: list[set[int]] = [set()]  # all that ends on the way; ``own`` has what does not end above already
        self.own: list[list[int]] = [[]]
        self.keys, self.ways = np.empty(0, np.int64), np.empty(0, np.int64)
        self._pack()

    def _pack(self) -> None:
        self.length = np.array([len(x) for x in self.own], np.int64)
        self.first = np.cumsum(self.length) - self.length
        self.held = np.array([c for x in self.own for c in x], np.int64)

    def _places(self, levels: np.ndarray) -> list[tuple[np.ndarray, np.ndarray]]:
        """By level: the nodes there, and which node of the level above each lies in; kept while batches have the same shape."""
        if not self.shape or not np.array_equal(self.shape[0], levels):
            at, above = [], None
            for level in range(1, int(levels.max(initial=0)) + 1):
                here = np.flatnonzero(levels == level)
                at.append((here, None if above is None else above[np.searchsorted(above, here) - 1]))
                above = here
            self.shape = (levels, at)
        return self.shape[1]

    def _find(self, keys: np.ndarray) -> np.ndarray:
        at = np.searchsorted(self.keys, keys)
        known = at < len(self.keys)
        known[known] = self.keys[at[known]] == keys[known]
        if not known.all():
            new = np.unique(keys[~known])
            named = list(self.ids)
            for key in new.tolist():
                above, name = key >> 32, named[key & 0xFFFFFFFF]
                names = (*self.names[above], name)
                ends = self.ends(names)
                self.own.append(sorted(self.columns[q] for q in ends - self.all[above]))
                self.all.append(ends | self.all[above])
                self.names.append(names)
            self.keys = np.concatenate([self.keys, new])
            self.ways = np.concatenate([self.ways, np.arange(len(self.names) - len(new), len(self.names))])
            order = np.argsort(self.keys)
            self.keys, self.ways = self.keys[order], self.ways[order]
            at = np.searchsorted(self.keys, keys)
        return self.ways[at]

    def _named(self, names: pa.Array, marks: pa.Array | None) -> np.ndarray:
        """The number of each node's name, marks included."""
        of, at = _coded(names, NO_NAME)
        if marks is not None:
            held, which = _coded(marks, "")
            pairs, at = np.unique(at * len(held) + which, return_inverse=True)
            of = [of[p // len(held)] + MARK + held[p % len(held)] for p in pairs.tolist()]
        return np.array([self.ids.setdefault(n, len(self.ids)) for n in of], np.int64)[at]

    def number(self, levels: pa.Array, names: pa.Array, marks: pa.Array | None = None) -> np.ndarray:
        """The way of each node of a batch, in order."""
        if len(self.names) > REMEMBERED:
            self._clear()
        met = len(self.names)
        ids = self._named(names, marks)
        out = np.zeros(len(ids), np.int64)
        for here, above in self._places(levels.to_numpy(zero_copy_only=False)):
            out[here] = self._find(ids[here] if above is None else (out[above] << 32) | ids[here])
        if len(self.names) > met:
            self._pack()
        return out

    def matches(self, ways: np.ndarray, doc: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """(document, column) pairs, each once and sorted; ``doc`` is each node's document, of ``n``."""
        each = self.length[ways]
        hit = np.flatnonzero(each)
        each, doc = each[hit], doc[hit]
        ends = np.cumsum(each)
        inside = np.arange(ends[-1] if len(ends) else 0) - np.repeat(ends - each, each)
        column, doc = self.held[np.repeat(self.first[ways[hit]], each) + inside], np.repeat(doc, each)
        width, docs, columns = max(1, len(self.columns)), [], []
        step = max(1, CELLS // width)
        for lo in range(0, n, step):
            a, b = np.searchsorted(doc, (lo, lo + step))
            table = np.zeros((min(step, n - lo), width), bool)
            table[doc[a:b] - lo, column[a:b]] = True
            at, what = np.nonzero(table)
            docs.append(at + lo)
            columns.append(what)
        return (np.concatenate(docs), np.concatenate(columns)) if docs else (doc, column)


def _coded(values: pa.Array, missing: str) -> tuple[list[str], np.ndarray]:
    coded = values.dictionary_encode()
    of = coded.dictionary.to_pylist()
    return [*of, missing], coded.indices.fill_null(len(of)).to_numpy().astype(np.int64)


def _flat(batch: pa.RecordBatch) -> tuple[np.ndarray, list[pa.Array]]:
    """How many nodes each row has, and the levels, names and marks of all."""
    return np.diff(batch.column(1).offsets.to_numpy()), [c.flatten() for c in batch.columns[1:]]


class Twigs:
    """The twigs a worker has met, and which columns each matches."""

    def __init__(self, ends: Callable[[tuple[str, ...]], set[int]], columns: dict[int, int]):
        self.ends, self.columns = ends, columns
        self._clear()

    def _clear(self) -> None:
        self.ids: dict[str, int] = {}
        self.table = np.zeros((1, len(self.columns)), bool)  # row 0 is for what is missing
        self.live, self.short = np.empty(0, np.int64), self.table[:, :0]  # columns that some twig matches

    def _place(self, twigs: list[str]) -> np.ndarray:
        if new := [t for t in twigs if t not in self.ids]:
            rows = np.zeros((len(new), len(self.columns)), bool)
            for row, twig in zip(rows, new):
                self.ids[twig] = len(self.ids) + 1
                row[[self.columns[q] for t in twig.split(NEXT) for q in self.ends(tuple(t.split(STEP)))]] = True
            self.table = np.concatenate([self.table, rows])
            self.live = np.flatnonzero(self.table.any(axis=0))
            self.short = np.ascontiguousarray(self.table[:, self.live])
        return np.array([*(self.ids[t] for t in twigs), 0], np.int64)

    def number(self, twigs: list[pa.Array]) -> list[np.ndarray]:
        """By column: the table's row of each document's twig."""
        if self.table.size > CELLS:
            self._clear()
        out = []
        for column in twigs:
            of, at = _coded(column, "")
            out.append(self._place(of[:-1])[at])
        return out

    def slices(self, batch: pa.RecordBatch, cells: int) -> Iterator[tuple[int, np.ndarray]]:
        """(first document, (document, live column) table) of one slice of a batch after the other."""
        at = self.number(batch.columns[1:])
        step = max(1, cells // max(1, len(self.live)))
        for lo in range(0, batch.num_rows, step):
            hit = self.short[at[0][lo : lo + step]]
            for more in at[1:]:
                hit |= self.short[more[lo : lo + step]]
            yield lo, hit


def _held(docs: DataFrame) -> bool:
    """Whether documents come as twigs."""
    return "nodes" not in docs.columns


def _twigs_judged(docs: DataFrame, columns: list[int], known_of: Callable[[], Twigs], tally: bool) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, ids = known_of(), np.array(columns, np.int64)
        for batch in batches:
            doc_id = batch.column(0).to_numpy()
            for lo, hit in known.slices(batch, CELLS):
                row, column = np.nonzero(hit)
                found, counts = np.unique(row, return_counts=True)
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(counts)]), pa.int32()), pa.array(ids[known.live[column]], pa.int64()))
                yield pa.RecordBatch.from_arrays([pa.array(doc_id[lo + found], pa.int64()), lists], ["doc_id", "matched"])

    def tallied(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, ids = known_of(), np.array(columns, np.int64)
        docs, total, folded = np.zeros(len(ids), np.int64), np.zeros(len(ids), object), np.zeros(len(ids), np.int64)
        for batch in batches:
            doc_id = batch.column(0).to_numpy()
            for lo, hit in known.slices(batch, SPREAD):
                own, n = doc_id[lo : lo + len(hit)], np.count_nonzero(hit, axis=0)
                docs[known.live] += n
                each, some = known.live[n == len(own)], np.flatnonzero((n > 0) & (n < len(own)))
                spread, some = np.where(hit[:, some], own[:, None], 0), known.live[some]
                folded[each] ^= np.bitwise_xor.reduce(own)
                folded[some] ^= np.bitwise_xor.reduce(spread, axis=0)
                wide = max(int(own.max()), -int(own.min())) >= (1 << 62) // len(own)
                total[each] += int((own.astype(object) if wide else own).sum())
                total[some] += (spread.astype(object) if wide else spread).sum(axis=0)
        met = np.flatnonzero(docs)
        yield pa.RecordBatch.from_arrays(
            [pa.array(ids[met], pa.int64()), pa.array(docs[met], pa.int64()), pa.array(total[met].tolist(), pa.int64()), pa.array(folded[met], pa.int64())],
            ["query_id", "docs", "total", "folded"])

    if tally:
        return docs.mapInArrow(tallied, "query_id long, docs long, total long, folded long")
    return docs.mapInArrow(run, "doc_id long, matched array<long>")


def judged(docs: DataFrame, index: StepIndex, tests: list, judge_of: Callable[[], Judge], once: bool, tally: bool = False) -> DataFrame:
    """doc_id, matched (sorted): ``judge_of`` gives a worker the judge of a chain. ``once``: documents come whole.

    ``tally`` (whole documents as twigs): the rows of ``totals``, for a part of the documents each.
    """
    if _held(docs):
        ship(docs.sparkSession)
        ids, has = sorted(index.paths), bool(tests)

        def known_of() -> Twigs:
            judge = judge_of()
            return Twigs(lambda names: set(judge(chain(names, has))), {q: i for i, q in enumerate(ids)})

        got = _twigs_judged(docs, ids, known_of, tally)
        return got if once else _gathered(got)
    context, columns, has_tests = ship(docs.sparkSession).sparkContext, sorted(index.paths), bool(tests)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        judge = judge_of()
        ways = Ways(lambda names: set(judge(chain(names, has_tests))), {q: i for i, q in enumerate(columns)})
        ids = np.array(columns, np.int64)
        for batch in batches:
            sizes, fields = _flat(batch)
            doc_id = batch.column(0).to_numpy()
            fresh = np.ones(len(doc_id), bool)
            if not once:  # neighbouring pieces of one document become one row
                fresh[1:] = doc_id[1:] != doc_id[:-1]
            row = np.cumsum(fresh) - 1
            n = int(fresh.sum())
            doc, column = ways.matches(ways.number(*fields), np.repeat(row, sizes), n)
            found, counts = np.unique(doc, return_counts=True)
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(counts)]), pa.int32()), pa.array(ids[column], pa.int64()))
            yield pa.RecordBatch.from_arrays([pa.array(doc_id[fresh][found], pa.int64()), lists], ["doc_id", "matched"])

    got = outlines(docs, tests).mapInArrow(run, "doc_id long, matched array<long>")
    return got if once else _gathered(got)


def _gathered(pieces: DataFrame) -> DataFrame:
    return pieces.groupBy("doc_id").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("matched")))).alias("matched"))


def distinct_ways(docs: DataFrame, tests: list) -> DataFrame:
    """names: every way of the documents once, as an outline's names; the first of the two passes of the set engine."""
    ship(docs.sparkSession)
    if _held(docs):
        def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            told: set[str] = set()
            for batch in batches:
                new = {t for c in batch.columns for joined in c.unique().to_pylist() if joined is not None for t in joined.split(NEXT)} - told
                if len(told) > REMEMBERED:
                    told.clear()
                told |= new
                yield pa.RecordBatch.from_arrays([pa.array(sorted(new), pa.string())], ["twig"])

        return docs.drop("doc_id").mapInArrow(each, "twig string").distinct().select(F.split("twig", STEP).alias("names"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ways, told = Ways(lambda names: set(), {}), 1
        for batch in batches:
            ways.number(*_flat(batch)[1])
            told = told if told <= len(ways.names) else 1
            if told < len(ways.names):
                yield pa.RecordBatch.from_arrays([pa.array(ways.names[told:], pa.list_(pa.string()))], ["names"])
                told = len(ways.names)

    return outlines(docs, tests).mapInArrow(run, "names array<string>").distinct()


def chains(ways: DataFrame, tests: list) -> DataFrame:
    """Each way (path_id, names) as a document of the set engine."""
    each = ways.select(F.col("path_id").alias("doc_id"), "names", F.posexplode("names").alias("i", "name"))
    bare = (lambda c: F.expr(f"substring_index({c}, '{MARK}', 1)")) if tests else F.expr
    marks = F.expr(f"map_from_entries(transform(filter(split(substring_index(name, '{MARK}', -1), ','), k -> k <> ''), k -> named_struct('key', concat('#', k), 'value', '')))")
    return each.select(
        "doc_id", F.col("i").alias("pre"), F.size("names").alias("fin"), (F.col("i") + 1).alias("level"), F.nullif(bare("name"), F.lit(NO_NAME)).alias("tag"),
        (marks if tests else F.lit(None).cast("map<string,string>")).alias("attrs"), F.lit(None).cast("string").alias("text"),
        F.concat(F.lit("/"), F.array_join(F.transform(F.slice("names", F.lit(1), F.col("i") + 1), lambda n: F.substring_index(n, MARK, 1) if tests else n), "/")).alias("label_path"))


def _by_events(index: StepIndex, screen: bool) -> Callable[[], Judge]:
    sent = index.spark.sparkContext.broadcast(events.index_parts(index))

    def judge_of() -> Judge:
        engine = events.Engine(sent.value, screen, "contextual")
        return lambda doc: engine.run(doc)[0]

    return judge_of


def _by_sets(docs: DataFrame, index: StepIndex, tests: list, screen: bool, **how) -> Callable[[], Judge]:
    scratch = Scratch(index.spark, "ways")
    ways = scratch.keep(distinct_ways(docs, tests).withColumn("path_id", F.xxhash64("names")))
    nodes = scratch.keep(chains(ways, tests))
    hits = SetMatcher(nodes, index, **how).matches(survivors(nodes, index) if screen else None)
    lists = hits.groupBy(F.col("doc_id").alias("path_id")).agg(F.collect_list("query_id").alias("queries")).join(ways, "path_id")
    known = {tuple((t, *sorted(m)) for t, m in (unmarked(n, bool(tests)) for n in r["names"])): r["queries"] for r in lists.select("names", "queries").collect()}
    sent = index.spark.sparkContext.broadcast(known)

    def judge_of() -> Judge:
        return lambda doc: sent.value.get(tuple((x[3], *sorted(x[4])) for x in doc), [])

    return judge_of


def filter_docs(docs: DataFrame, index: StepIndex, screen: bool = False, engine: str = "events", once: bool = True, **how) -> DataFrame:
    """doc_id, matched (sorted) of the documents that match anything; engine 'events' or 'sets'. ``once``: no document comes in pieces."""
    if not simple(index):
        raise ValueError("ways can't judge nested paths")
    index, tests = marked(index)
    if engine == "sets" and _held(docs):  # read twice: twigs are small once written, the joins below them are not
        docs = Scratch(index.spark, "twigs").keep(docs)
    judge_of = _by_events(index, screen) if engine == "events" else _by_sets(docs, index, tests, screen, **how)
    return judged(docs, index, tests, judge_of, once)


def totals(docs: DataFrame, index: StepIndex, screen: bool = False) -> DataFrame:
    """query_id, docs, total, folded: how many whole documents, given as twigs, match a query, and the sum and exclusive or of their ids."""
    if not simple(index):
        raise ValueError("ways can't judge nested paths")
    index, tests = marked(index)
    got = judged(docs, index, tests, _by_events(index, screen), True, True)
    if "matched" in got.columns:  # not tallied by the worker
        got = got.select("doc_id", F.explode("matched").alias("query_id")).select("query_id", F.lit(1).alias("docs"), F.col("doc_id").alias("total"), F.col("doc_id").alias("folded"))
    return got.groupBy("query_id").agg(F.sum("docs").alias("docs"), F.sum("total").alias("total"), F.expr("bit_xor(folded)").alias("folded"))
