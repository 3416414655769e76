"""The subscription book: users' subscriptions as boolean combinations of path queries, and delivery.

``evaluate`` needs matches and documents only: the combinations become clauses (sets of required and of excluded query
ids), so a subscription is judged by counting and no expression is interpreted per row.
"""

from __future__ import annotations

import re
from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve.sizes import side

_TOKEN = re.compile(r"\s*(and\b|or\b|not\b|\(|\)|\d+)")


def clauses(expr: str) -> list[tuple[frozenset[int], frozenset[int]]]:
    """``expr`` over query ids (``1 and (2 or not 3)``) as alternatives of (needed, excluded)."""
    tokens, pos = [], 0
    while pos < len(expr.rstrip()):
        m = _TOKEN.match(expr, pos)
        if not m:
            raise ValueError(f"can't read {expr!r} at {pos}")
        tokens.append(m[1])
        pos = m.end()

    def either(neg: bool):
        parts = [both(neg)]
        while tokens and tokens[0] == "or":
            tokens.pop(0)
            parts.append(both(neg))
        return meet(parts) if neg else sum(parts, [])

    def both(neg: bool):
        parts = [single(neg)]
        while tokens and tokens[0] == "and":
            tokens.pop(0)
            parts.append(single(neg))
        return sum(parts, []) if neg else meet(parts)

    def single(neg: bool):
        if not tokens:
            raise ValueError(f"{expr!r} ends too soon")
        t = tokens.pop(0)
        if t == "not":
            return single(not neg)
        if t == "(":
            inner = either(neg)
            if not tokens or tokens.pop(0) != ")":
                raise ValueError(f"{expr!r}: a bracket is missing")
            return inner
        if not t.isdigit():
            raise ValueError(f"{expr!r}: {t!r} isn't a query id")
        one = frozenset([int(t)])
        return [(frozenset(), one)] if neg else [(one, frozenset())]

    def meet(parts):
        return [(frozenset().union(*(c[0] for c in cs)), frozenset().union(*(c[1] for c in cs))) for cs in product(*parts)]

    out = either(False)
    if tokens:
        raise ValueError(f"{expr!r}: {tokens[0]!r} is left over")
    return sorted({c for c in out if not c[0] & c[1]}, key=lambda c: (sorted(c[0]), sorted(c[1])))


def evaluate(matches: DataFrame, docs: DataFrame, subs) -> DataFrame:
    """(doc_id, sub_id, user_id): ``docs`` (doc_id) matter for subscriptions that hold without any match.

    ``subs``: (sub_id, user_id, expr), as a list or a table (collected: subscriptions are metadata, and their clauses are
    broadcast only within the bound). A clause is named by (sub_id, its number); what would exclude it is looked up only
    in documents that hold all it needs.
    """
    spark = matches.sparkSession
    if isinstance(subs, DataFrame):
        subs = [(r["sub_id"], r["user_id"], r["expr"]) for r in subs.select("sub_id", "user_id", "expr").collect()]
    needed, banned, bare = [], [], []
    for sub_id, _, expr in subs:
        for k, (need, ban) in enumerate(clauses(expr)):
            needed += [(q, sub_id, k, len(need)) for q in need]
            banned += [(sub_id, k, q) for q in ban]
            if not need:
                bare.append((0, sub_id, k))
    met = matches.select("doc_id", "query_id").join(side(spark, needed, "query_id long, sub_id long, k int, size int"), "query_id")
    held = met.groupBy("doc_id", "sub_id", "k", "size").agg(F.count(F.lit(1)).alias("n")).where("n = size").select("doc_id", "sub_id", "k")
    if bare:
        each = docs.select("doc_id").distinct().withColumn("every", F.lit(0))
        held = held.unionByName(each.join(side(spark, bare, "every int, sub_id long, k int"), "every").drop("every"))
    if banned:
        asked = held.join(side(spark, banned, "sub_id long, k int, query_id long"), ["sub_id", "k"])
        broken = asked.join(matches.select("doc_id", "query_id"), ["doc_id", "query_id"], "left_semi").select("doc_id", "sub_id", "k").distinct()
        held = held.join(broken, ["doc_id", "sub_id", "k"], "left_anti")
    users = side(spark, [(s, u) for s, u, _ in subs], "sub_id long, user_id long")
    return held.select("doc_id", "sub_id").distinct().join(users, "sub_id").select("doc_id", "sub_id", "user_id")


def unicast(accepted: DataFrame, docs: DataFrame) -> DataFrame:
    """(user_id, doc_id, body): the whole document once to each interested user."""
    return accepted.select("user_id", "doc_id").distinct().join(docs.select("doc_id", "body"), "doc_id")


def write_deliveries(deliveries: DataFrame, path: str, batch_id: int, buckets: int = 64) -> None:
    """Idempotent by (batch, bucket of user): a batch that is written again replaces itself."""
    rows = deliveries.withColumn("bucket", F.pmod(F.xxhash64("user_id"), F.lit(buckets)))
    rows.repartition("bucket").write.mode("overwrite").partitionBy("bucket").parquet(f"{path}/batch={batch_id}")
