"""``filter_docs``: which documents satisfy which queries, by any combination of the methods.

engine='sets'    joins over nodes (``match.sets``), every feature of the path language
engine='paths'   structure-only queries are judged once per distinct label path, then joined back: the corpus is
                 reduced to (document, path) pairs and never meets the query set itself
engine='events'  one document at a time through the automata, no shuffle beside gathering a document (``match.events``)
engine='auto'    'paths' if no query has a filter, else 'sets'

Documents given whole or in pieces, as rows (doc_id, nodes), are judged way by way by the engines 'sets' and 'events' if no query
has a nested path (``match.ways``): each engine meets a way once, as a document of its own.

start='first' or 'balanced' comes with the index; ``screen`` is True, False or 'auto'. A screened document is judged
in two passes by the engines 'sets' and 'events'. The engine 'paths' never looks at a document twice, as its queries
meet label paths only: there the screen is the same test on one path's names. ``text='deep'`` lets text filters see all
text beneath an element instead of its own.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve.index.build import StepIndex
from pathsieve.match import events, ways
from pathsieve.match.screen import survivor_share, survivors
from pathsieve.match.sets import SetMatcher
from pathsieve.scratch import Scratch
from pathsieve.shred.markup import deep_text
from pathsieve.sizes import BROADCAST_BYTES, side

#: 'auto' screens where at most this share of the queries survives.
WORTH_SCREENING = 0.5


def filter_docs(
    nodes: DataFrame, index: StepIndex, screen: bool | str = False, engine: str = "auto", nested: str = "contextual", prefix: str = "pattern",
    stop_on_match: bool = False, share_queries: bool = False, text: str = "own", pieces: bool = False,
) -> DataFrame:
    """(doc_id, query_id) of every match, each once. ``pieces``: rows (doc_id, nodes) are pieces of documents (``match.ways``)."""
    if text not in ("own", "deep"):
        raise ValueError(text)
    if share_queries:
        return _shared(nodes, index, screen=screen, engine=engine, nested=nested, prefix=prefix, stop_on_match=stop_on_match, text=text, pieces=pieces)
    if text == "deep":
        nodes = deep_text(nodes)
    structural = not any(s.filtered for a in index.automata.values() for s in a.steps)
    if engine == "auto":
        engine = "paths" if structural else "sets"
    if engine == "paths" and not structural:
        raise ValueError("label paths can't judge filters")
    if screen == "auto":
        screen = survivor_share(nodes, index) <= WORTH_SCREENING
    twigs = "w0" in nodes.columns
    if (twigs or "nodes" in nodes.columns) and engine in ("sets", "events") and ways.simple(index) and (twigs or pieces or len(index.paths) <= events.SHARD_QUERIES):
        how = {} if engine == "events" else {"prefix": prefix, "stop_on_match": stop_on_match}
        return ways.filter_docs(nodes, index, bool(screen), engine, once=not pieces, **how).select("doc_id", F.explode("matched").alias("query_id"))
    if pieces:
        raise ValueError("only ways are judged piece by piece")
    if engine == "events":
        return events.filter_docs(nodes, index, bool(screen), nested=nested).select("doc_id", F.explode("matched").alias("query_id"))
    if engine == "paths":
        return by_label_paths(nodes, index, bool(screen)).select("doc_id", F.explode("queries").alias("query_id"))
    restrict = survivors(nodes, index) if screen else None
    return SetMatcher(nodes, index, nested, prefix, stop_on_match).matches(restrict)


def path_chains(paths: DataFrame) -> DataFrame:
    """Each distinct label path (path_id, label_path) as a document of its own: a chain of nodes."""
    parts = paths.select(F.col("path_id").alias("doc_id"), F.split(F.substring("label_path", 2, 1 << 30), "/").alias("names"))
    each = parts.select("doc_id", "names", F.posexplode("names").alias("i", "tag"))
    return each.select(
        "doc_id", F.col("i").alias("pre"), F.size("names").alias("fin"), (F.col("i") + 1).alias("level"), "tag",
        F.lit(None).cast("map<string,string>").alias("attrs"), F.lit(None).cast("string").alias("text"),
        F.concat(F.lit("/"), F.array_join(F.slice("names", F.lit(1), F.col("i") + 1), "/")).alias("label_path"))


def by_label_paths(nodes: DataFrame, index: StepIndex, screen: bool = False) -> DataFrame:
    """doc_id, queries (its matches, sorted): structure-only matching, where the index meets each distinct label path once.

    ``screen`` drops (path, query) pairs whose names the path lacks, which is the screen applied to one path. What is
    shuffled of the corpus is a document's set of matched paths; queries are looked up and made distinct after that,
    within the document's own task, so the (document, query) pairs themselves never move.
    """
    paths = nodes.select("label_path").distinct().withColumn("path_id", F.xxhash64("label_path"))
    scratch = Scratch(index.spark, "paths")
    paths = scratch.keep(paths)
    chains = scratch.keep(path_chains(paths))
    hits = SetMatcher(chains, index).matches(survivors(chains, index) if screen else None)
    lists = hits.groupBy(F.col("doc_id").alias("path_id")).agg(F.sort_array(F.collect_set("query_id")).alias("queries"))
    lists = scratch.keep(lists.join(paths, "path_id"))
    size = lists.agg(F.coalesce(F.sum(8 * F.size("queries") + F.octet_length("label_path") + 64), F.lit(0))).first()[0]
    near = F.broadcast if size <= BROADCAST_BYTES else (lambda df: df.hint("merge"))
    held = nodes.select("doc_id", "label_path").join(near(lists.select("label_path", "path_id")), "label_path").groupBy("doc_id").agg(F.collect_set("path_id").alias("ids"))
    met = held.select("doc_id", F.explode("ids").alias("path_id")).join(near(lists.drop("label_path")), "path_id")
    return met.groupBy("doc_id").agg(F.sort_array(F.array_distinct(F.flatten(F.collect_list("queries")))).alias("queries"))


def _shared(nodes: DataFrame, index: StepIndex, **how) -> DataFrame:
    """Queries that read alike are matched once under the least id and handed back to all of theirs."""
    from pathsieve.index import build as ix

    first: dict[str, int] = {}
    same = [(first.setdefault(p, q), q) for q, p in sorted(index.paths.items())]
    one = ix.remove(index, [q for rep, q in same if rep != q])
    got = filter_docs(nodes, one, **how).withColumnRenamed("query_id", "rep")
    return got.join(side(index.spark, same, "rep long, query_id long"), "rep").select("doc_id", "query_id")
