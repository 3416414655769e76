"""Cost and accuracy measures over matches, indexes and runs of the event engine."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pathsieve.index.build import StepIndex
from pathsieve.sizes import side

Z90 = 1.645


def filter_time(plan: DataFrame) -> float:
    """Seconds to compute every row of a plan, written nowhere."""
    began = time.perf_counter()
    plan.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def interval(seen: list[float]) -> tuple[float, float]:
    """Mean, and half the width of its 90 % confidence interval (infinite for a single value)."""
    n, mean = len(seen), sum(seen) / max(1, len(seen))
    sd = math.sqrt(sum((x - mean) ** 2 for x in seen) / (n - 1)) if n > 1 else math.inf
    return mean, Z90 * sd / math.sqrt(max(1, n))


def by_hash(column: str):
    """A window over few rows in a fixed pseudo-random order."""
    return Window.orderBy(F.xxhash64(column), column)


def repeat_until(run: Callable[[], float], rel: float = 0.03, max_runs: int = 20, min_runs: int = 3) -> dict:
    """Repeat until the 90 % confidence interval of the mean is within ``rel`` of it (or ``max_runs``)."""
    seen: list[float] = []
    while True:
        seen.append(run())
        n, (mean, half) = len(seen), interval(seen)
        if n >= min_runs and (half <= rel * mean or n >= max_runs):
            return {"mean": mean, "half_width": half, "runs": n, "reached": half <= rel * mean}


def matched_share(matches: DataFrame, n_queries: int, n_docs: int) -> DataFrame:
    """One row: matches, share of the query set that an average document matches."""
    return matches.agg(F.count(F.lit(1)).alias("matches")).select("matches", (F.col("matches") / F.lit(float(n_queries * n_docs))).alias("share"))


def counter_shares(compared: DataFrame, n_queries: int) -> DataFrame:
    """Per variant of ``events.compare``: means over documents; matched, touched, entered and screened_in as shares of the query set."""
    p = float(n_queries)
    return compared.groupBy("variant").agg(
        F.count(F.lit(1)).alias("docs"), *((F.avg(c) / p).alias(c) for c in ("matched", "touched", "entered", "screened_in")),
        *(F.avg(c).alias(c) for c in ("step_checks", "promotions", "prefix_checks", "prefix_failures", "micros")))


def touched(nodes: DataFrame, index: StepIndex) -> DataFrame:
    """doc_id, touched: queries with a live start entry under a name of the document (before any promotion), by joins alone."""
    live = side(index.spark, [(r[0], r[1]) for r in index.entries(True)], "tag string, query_id long")
    names = nodes.select("doc_id", "tag").distinct()
    if "*" in index.lengths:
        names = names.unionByName(nodes.select("doc_id").distinct().withColumn("tag", F.lit("*")))
    return names.join(live, "tag").groupBy("doc_id").agg(F.count_distinct("query_id").alias("touched"))


def start_checks(nodes: DataFrame, index: StepIndex) -> DataFrame:
    """doc_id, start_checks: start entries inspected over all open events."""
    sizes = side(index.spark, sorted(index.lengths.items()), "tag string, n long")
    named = nodes.select("doc_id", "tag")
    if "*" in index.lengths:
        named = named.unionByName(nodes.select("doc_id", F.lit("*").alias("tag")))
    return named.join(sizes, "tag").groupBy("doc_id").agg(F.sum("n").alias("start_checks"))


def list_profile(index: StepIndex) -> dict:
    """Length of the live lists: names, longest, mean, quantiles, coefficient of variation, Gini coefficient."""
    xs = sorted(index.lengths.values())
    n = len(xs)
    if not n:
        return {"names": 0, "longest": 0, "mean": 0.0, "p50": 0, "p95": 0, "p99": 0, "cv": 0.0, "gini": 0.0}
    mean = sum(xs) / n
    at = lambda q: xs[min(n - 1, int(q * n))]
    sd = math.sqrt(sum((x - mean) ** 2 for x in xs) / n)
    gini = sum((2 * (i + 1) - n - 1) * x for i, x in enumerate(xs)) / (n * sum(xs))
    return {"names": n, "longest": xs[-1], "mean": mean, "p50": at(0.5), "p95": at(0.95), "p99": at(0.99), "cv": sd / mean, "gini": gini}


def index_size(index: StepIndex, screened: bool = False) -> dict:
    """Entries of the live and parked lists and of the key lists, and bytes of their rows by a fixed rate per field."""
    live, parked = index.entries(True), index.entries(False)
    size = lambda rows: sum(8 + 4 * 3 + 2 + len(r[0]) + len(r[5] or "") for r in rows)
    out = {"live": len(live), "parked": len(parked), "keys": 0, "bytes": size(live) + size(parked)}
    if screened:
        from pathsieve.match.screen import choose_keys

        keys = choose_keys(index)
        out["keys"] = sum(k is not None for _, k, _ in keys)
        out["bytes"] += sum(8 + len(k or "") + sum(2 + len(x) for x in names) for _, k, names in keys)
    return out


def mean_query_depth(index: StepIndex) -> float:
    """Mean number of location steps of the queries."""
    lengths = [sum(s.min_gap for s in a.steps) or a.least_depth for a in index.mains]
    return sum(lengths) / max(1, len(lengths))


def observed_selectivity(nodes: DataFrame) -> DataFrame:
    """One row: elements, those with the dummy attribute, their share."""
    has = F.coalesce(F.map_contains_key("attrs", F.lit("dummy")), F.lit(False)).cast("long")
    return nodes.agg(F.count(F.lit(1)).alias("elements"), F.sum(has).alias("marked")).withColumn("share", F.col("marked") / F.col("elements"))


def precision_recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: true_pos, found, truth, precision, recall of (doc_id, query_id) pairs."""
    a = found.select("doc_id", "query_id").distinct().withColumn("f", F.lit(1))
    b = truth.select("doc_id", "query_id").distinct().withColumn("t", F.lit(1))
    counts = a.join(b, ["doc_id", "query_id"], "full").agg(
        F.coalesce(F.sum(F.col("f") * F.col("t")), F.lit(0)).alias("true_pos"), F.coalesce(F.sum("f"), F.lit(0)).alias("found"), F.coalesce(F.sum("t"), F.lit(0)).alias("truth"))
    return counts.withColumn("precision", F.try_divide("true_pos", "found")).withColumn("recall", F.try_divide("true_pos", "truth"))


def speedup(basic: float, other: float) -> float:
    return basic / other if other else math.inf


def delivery_cost(deliveries: DataFrame) -> DataFrame:
    """One row: deliveries and bytes sent."""
    return deliveries.agg(F.count(F.lit(1)).alias("deliveries"), F.coalesce(F.sum(F.octet_length("body")), F.lit(0)).alias("bytes"))
