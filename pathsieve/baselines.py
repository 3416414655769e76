"""What the index is compared with: iterating all queries, keyword candidates, bags of words, and independent oracles."""

from __future__ import annotations

import re
from bisect import bisect_left, bisect_right
from collections import Counter

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathsieve.index.build import StepIndex
from pathsieve.match import ways
from pathsieve.match.events import Engine, as_documents, decoded, index_parts
from pathsieve.match.screen import required_names
from pathsieve.paths.steps import Automaton, path_regex
from pathsieve.session import ship
from pathsieve.sizes import side, with_every


class DocumentIndex:
    """One document, indexed by element name, asked query by query."""

    def __init__(self, doc: list, engine: Engine):
        self.doc, self.engine, self.memo = doc, engine, {}
        self.places: dict[str, list[int]] = {"*": list(range(len(doc)))}
        for i, node in enumerate(doc):
            self.places.setdefault(node[3], []).append(i)
        self.starts = [node[0] for node in doc]
        self.depth = max((node[2] for node in doc), default=0)

    def holds(self, a: Automaton) -> bool:
        if not a.steps:
            return self.depth >= a.least_depth
        return any(self._from(a, 0, i, 0) for i in self.places.get(a.steps[0].tag, ()))

    def _from(self, a: Automaton, k: int, i: int, level: int) -> bool:
        s, node = a.steps[k], self.doc[i]
        gap = node[2] - level
        if (gap < s.min_gap if s.gap_open else gap != s.min_gap) or s.dnf and not self.engine.settled(a.query_id, s, i, self.doc, self.memo):
            return False
        if k + 1 == len(a.steps):
            return True
        below = self.places.get(a.steps[k + 1].tag, ())
        end = bisect_left(self.starts, node[1])
        return any(self._from(a, k + 1, j, node[2]) for j in below[bisect_right(below, i) : bisect_left(below, end)])


def _judged(docs: DataFrame, index: StepIndex, candidates: str | None) -> DataFrame:
    """Each document evaluates its candidate queries (all, if none are named) one by one through its index."""
    sent = ship(docs.sparkSession).sparkContext.broadcast(index_parts(index))
    cols = ["doc_id", "nodes", *([candidates] if candidates else [])]

    def run(batches):
        engine = Engine(sent.value, False, "contextual")
        mains = {q: a for (q, b), a in engine.automata.items() if b == 0}
        for batch in batches:
            out = []
            for k, doc in enumerate(decoded(batch.column(1))):
                indexed = DocumentIndex(doc, engine)
                out.append([q for q in (batch.column(2)[k].as_py() if candidates else mains) if indexed.holds(mains[q])])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.list_(pa.int64()))], ["doc_id", "matched"])

    return docs.select(*cols).mapInArrow(run, "doc_id long, matched array<long>").select("doc_id", F.explode("matched").alias("query_id"))


def scan_all(nodes: DataFrame, index: StepIndex) -> DataFrame:
    """Every document is indexed by name and tested against every query: the first brute force."""
    return _judged(as_documents(nodes), index, None)


def _words_of(test: tuple) -> set[str]:
    """Words that a text must hold for a test to be true; the ends of a value that may lie inside a word are left out."""
    kind, _, op, value, num, _, neg = test
    if kind != "text" or neg or num is not None or op not in ("=", "contains", "starts"):
        return set()
    words = re.split(r"[ \t\n\x0b\f\r]+", value)
    words = words if op == "=" else words[:-1] if op == "starts" else words[1:-1]
    return {"'" + w for w in words if w}


def keywords_of(index: StepIndex) -> list[tuple[int, list[str]]]:
    """query_id and all that its main path insists on: element names, @names of attributes and 'words of text in single filters."""
    out = []
    for a in index.mains:
        words = set(required_names(index, a.query_id))
        for s in a.steps:
            if len(s.dnf) == 1:
                words.update("@" + leaf[1] for leaf in s.dnf[0] if leaf[0] == "attr" and not leaf[6])
                for leaf in s.dnf[0]:
                    words |= _words_of(leaf)
        out.append((a.query_id, sorted(words)))
    return out


def keyword_then_check(nodes: DataFrame, index: StepIndex) -> DataFrame:
    """Queries inverted by keyword (names, attribute names, words); a document tests those all of whose keywords it holds."""
    spoken = F.transform(F.filter(F.split(F.coalesce("text", F.lit("")), r"\s+"), lambda w: w != ""), lambda w: F.concat(F.lit("'"), w))
    marks = F.coalesce(F.transform(F.map_keys("attrs"), lambda k: F.concat(F.lit("@"), k)), F.array().cast("array<string>"))
    words = nodes.select("doc_id", F.explode(F.concat(F.array("tag"), marks, spoken)).alias("word")).distinct()
    rows = keywords_of(index)
    listed = side(index.spark, [(w, q, len(ws)) for q, ws in rows for w in ws], "word string, query_id long, needed int")
    hit = words.join(listed, "word").groupBy("doc_id", "query_id", "needed").agg(F.count(F.lit(1)).alias("n")).where("n = needed").select("doc_id", "query_id")
    if free := [q for q, ws in rows if not ws]:
        hit = hit.unionByName(with_every(nodes.select("doc_id").distinct(), free))
    per = hit.groupBy("doc_id").agg(F.collect_list("query_id").alias("candidates"))
    return _judged(as_documents(nodes).join(per, "doc_id"), index, "candidates")


def keyword_then_check_ways(docs: DataFrame, index: StepIndex, pieces: bool = False) -> DataFrame:
    """The same for documents as rows (doc_id, nodes), whole or in pieces, and queries without nested paths.

    A way is a document here: its names and the marks of its filters are the keywords, and it tests the queries it has all of.
    """
    index, tests = ways.marked(index)
    sent = ship(docs.sparkSession).sparkContext.broadcast((index_parts(index), keywords_of(index)))

    def judge_of():
        parts, rows = sent.value
        engine = Engine(parts, False, "contextual")
        mains = {q: a for (q, b), a in engine.automata.items() if b == 0}
        needed = {q: len(ws) for q, ws in rows}
        listed: dict[str, list[int]] = {}
        for q, ws in rows:
            for w in ws:
                listed.setdefault(w, []).append(q)
        free = [q for q, n in needed.items() if not n]

        def judge(doc: list) -> list[int]:
            held = {x[3] for x in doc} | {"@" + k for x in doc for k in x[4]}
            met = Counter(q for w in held for q in listed.get(w, ()))
            indexed = DocumentIndex(doc, engine)
            return [q for q in (*free, *(q for q, n in met.items() if n == needed[q])) if indexed.holds(mains[q])]

        return judge

    return ways.judged(docs, index, tests, judge_of, once=not pieces).select("doc_id", F.explode("matched").alias("query_id"))


def bag_of_words(words: DataFrame, profiles: list[tuple[int, list[str]]], mode: str = "all", tau: float = 0.5) -> DataFrame:
    """(doc_id, query_id) by words alone. ``words``: doc_id, word (repeats count for cosine).

    mode='all': the document holds every word of the profile; 'cosine': cosine of word counts is ``tau`` or more.
    """
    spark = words.sparkSession
    prof = side(spark, [(q, w, len(set(ws))) for q, ws in profiles for w in sorted(set(ws))], "query_id long, word string, size int")
    counts = words.groupBy("doc_id", "word").agg(F.count(F.lit(1)).alias("n"))
    if mode == "all":
        return counts.join(prof, "word").groupBy("doc_id", "query_id", "size").agg(F.count(F.lit(1)).alias("k")).where("k = size").select("doc_id", "query_id")
    if mode != "cosine":
        raise ValueError(mode)
    norms = counts.groupBy("doc_id").agg(F.sqrt(F.sum(F.col("n") * F.col("n"))).alias("norm"))
    dots = counts.join(prof, "word").groupBy("doc_id", "query_id", "size").agg(F.sum("n").alias("dot"))
    return dots.join(norms, "doc_id").where(F.col("dot") / (F.col("norm") * F.sqrt("size")) >= tau - 1e-12).select("doc_id", "query_id")


def by_regex(nodes: DataFrame, index: StepIndex) -> DataFrame:
    """Structure-only queries as patterns over label paths, one compiled column per query: an independent oracle."""
    paths = nodes.select("doc_id", "label_path").distinct()
    hits = F.array_compact(F.array(*(F.when(F.col("label_path").rlike(path_regex(a)), F.lit(a.query_id)) for a in index.mains))) if index.mains else F.array()
    return paths.select("doc_id", F.explode(hits.cast("array<bigint>")).alias("query_id")).distinct()


def by_xpath(markup: DataFrame, index: StepIndex) -> DataFrame:
    """Spark's own ``xpath_boolean`` on well-formed markup (doc_id, body), one column per query: an independent oracle."""
    def written(path: str) -> str:
        shown = path if path.startswith("/") else "//" + path
        return re.sub(r"\.(?=[=<>!])", "text()", shown).replace('"', "'")

    tests = [F.when(F.expr(f'xpath_boolean(body, "{written(p)}")'), F.lit(q)) for q, p in sorted(index.paths.items())]
    return markup.select("doc_id", F.explode(F.array_compact(F.array(*tests)).cast("array<bigint>")).alias("query_id"))


def keyword_profiles(spark: SparkSession, index: StepIndex) -> list[tuple[int, list[str]]]:
    """A path query read as a bag: its names without structure."""
    return [(a.query_id, a.required) for a in index.mains if a.required]
