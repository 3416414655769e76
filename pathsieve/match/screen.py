"""The name screen: before any structure is looked at, drop queries that name an element the document lacks.

Every query is listed under one key name. A document's distinct names find the queries listed under them, and a
query survives if all its required names are there: those of its main path and of nested paths that every filter
alternative demands. Queries without a required name always survive.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathsieve.index.build import StepIndex
from pathsieve.sizes import chunks, with_every

KEY_ROW = "query_id long, key string, required array<string>"


def required_names(index: StepIndex, query_id: int) -> list[str]:
    """Names of the main path and of branches that are needed on every way through a filter (never under or / not)."""
    needed: set[str] = set()
    todo = [0]
    while todo:
        a = index.automata[query_id, todo.pop()]
        needed.update(a.required)
        for s in a.steps:
            if len(s.dnf) == 1:
                todo.extend(leaf[5] for leaf in s.dnf[0] if leaf[0] == "branch" and not leaf[6])
    return sorted(needed)


def choose_keys(index: StepIndex, policy: str = "balanced", frequency: dict[str, int] | None = None) -> list[tuple[int, str | None, list[str]]]:
    """(query_id, key, required): key by shortest key list so far, by first step, or by rarest name (``frequency``)."""
    lists: dict[str, int] = {}
    out = []
    for a in index.mains:
        names = required_names(index, a.query_id)
        if not names:
            out.append((a.query_id, None, []))
            continue
        if policy == "first":
            own = [s.tag for s in a.steps if s.tag != "*"]
            key = own[0] if own else names[0]
        elif policy == "rarest":
            key = min(names, key=lambda t: ((frequency or {}).get(t, 0), t))
        elif policy == "balanced":
            order = {t: i for i, t in enumerate(dict.fromkeys(s.tag for s in a.steps))}
            key = min(names, key=lambda t: (lists.get(t, 0), order.get(t, len(order)), t))
        else:
            raise ValueError(policy)
        lists[key] = lists.get(key, 0) + 1
        out.append((a.query_id, key, names))
    return out


def keys_table(spark: SparkSession, keys) -> DataFrame:
    return spark.createDataFrame([(q, k, r) for q, k, r in keys], KEY_ROW)


def occurrences(nodes: DataFrame) -> DataFrame:
    """doc_id, tags: the distinct names of every document."""
    return nodes.groupBy("doc_id").agg(F.collect_set("tag").alias("tags"))


def survivors(nodes: DataFrame, index: StepIndex, policy: str = "balanced", frequency: dict[str, int] | None = None) -> DataFrame:
    """(doc_id, query_id) that may match."""
    chosen = choose_keys(index, policy, frequency)
    occ = occurrences(nodes)
    present = occ.select("doc_id", "tags", F.explode("tags").alias("key"))
    out = None
    for part in chunks([r for r in chosen if r[1] is not None]):  # names are few, so documents aren't shuffled by them
        listed = present.join(F.broadcast(keys_table(index.spark, part)), "key").where(F.size(F.array_except("required", "tags")) == 0)
        out = listed.select("doc_id", "query_id") if out is None else out.unionByName(listed.select("doc_id", "query_id"))
    if free := [q for q, k, _ in chosen if k is None]:
        out = out.unionByName(with_every(occ.select("doc_id"), free))
    return out


def survivor_share(nodes: DataFrame, index: StepIndex, documents: int = 200) -> float:
    """Share of queries that survive on a sample of documents; what ``screen='auto'`` decides by."""
    ids = nodes.select("doc_id").distinct().orderBy(F.xxhash64("doc_id")).limit(documents)
    sample = nodes.join(F.broadcast(ids), "doc_id", "left_semi")  # at most ``documents`` ids
    n = ids.count() * len(index.paths)
    return survivors(sample, index).count() / n if n else 1.0
