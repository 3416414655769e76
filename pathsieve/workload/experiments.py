"""The experiment workloads: what is varied, and one row of measures per setting and variant.

``settings`` names the seven sweeps. ``counted`` runs a setting over whole documents and sums the counters (these are
the registered queries); ``timed`` adds documents until the filter time of every variant is known to 3 % at 90 %
confidence. Filter time is the event engine's, a document at a time and without making documents or queries.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathsieve import measures
from pathsieve.index import build as ix
from pathsieve.match import events
from pathsieve.operators import trees
from pathsieve.workload.queries import guide_rows, queries

VARIANTS = {"M1": ("first", False), "M2": ("balanced", False), "M3": ("first", True), "M4": ("balanced", True)}
SUMMED = ("touched", "entered", "screened_in", "step_checks", "promotions", "prefix_checks", "prefix_failures")


@dataclass(frozen=True)
class Setting:
    name: str
    profiles: int = 50_000
    depth: int = 5
    wild: float = 0.0
    filter_level: int = 0
    dummy_pct: int = 0
    theta: float = 0.0
    start: str = "name"
    rank: str = "frequency"
    descendant: float = 0.0

    def drawn(self, guide) -> list[tuple[int, str]]:
        return queries(
            guide, self.profiles, self.depth, self.wild, self.filter_level, self.theta, descendant=self.descendant, start=self.start, rank=self.rank)


def settings(profiles: int = 50_000, counts=(1_000, 10_000, 50_000, 100_000), depths=(1, 2, 3, 4, 5, 6, 8, 10)) -> list[Setting]:
    out = [Setting(f"X1{t}_P{p}", p, theta=th) for t, th in (("u", 0.0), ("s", 1.0)) for p in counts]
    out += [Setting(f"X2{t}_D{d}", profiles, d, theta=th) for t, th in (("u", 0.0), ("s", 1.0)) for d in depths]
    out += [Setting(f"X3_W{w}", profiles, 6, w / 100) for w in (20, 40, 60, 80)]
    out += [Setting(f"X4a_F{f}", profiles, 6, filter_level=f, dummy_pct=10) for f in (0, 1, 2, 3)]
    out += [Setting(f"X4b_S{s}", profiles, 6, filter_level=2, dummy_pct=s) for s in (1, 2, 5, 10, 20, 50, 100)]
    return out


def variants_of(spark: SparkSession, drawn: list[tuple[int, str]]) -> dict[str, tuple[ix.StepIndex, bool]]:
    by_start = {start: ix.build(spark, drawn, start) for start in ("first", "balanced")}
    return {v: (by_start[start], screened) for v, (start, screened) in VARIANTS.items()}


def counted(spark: SparkSession, sf_dir: str, setting: Setting, guide) -> DataFrame:
    """A row per variant: setting, variant, docs, matched and the sums of the counters over all documents."""
    docs = trees.sale_documents(spark, sf_dir, setting.depth, setting.dummy_pct)
    got = events.compare(docs, variants_of(spark, setting.drawn(guide)))
    sums = got.groupBy("variant").agg(F.count(F.lit(1)).alias("docs"), *(F.sum(c).alias(c) for c in ("matched", *SUMMED)))
    return sums.select(F.lit(setting.name).alias("setting"), "variant", "docs", "matched", *SUMMED)


def sample_documents(spark: SparkSession, sf_dir: str, setting: Setting, documents: int) -> DataFrame:
    """doc_id, nodes of a fixed sample of sale trees (how many an experiment times is its own choice, like its number of profiles)."""
    docs = trees.sale_documents(spark, sf_dir, setting.depth, setting.dummy_pct)
    return docs.orderBy(F.xxhash64("doc_id"), "doc_id").limit(documents)


def timed(spark: SparkSession, sf_dir: str, setting: Setting, guide=None, first: int = 160, most: int = 2560, variants=tuple(VARIANTS)) -> list[dict]:
    """One dict per variant: mean microseconds a document with its 90 % interval, shares of the query set, counters, list skew, bytes.

    Documents are added, as many again each time, until every variant's interval is within 3 % of its mean or ``most`` are used;
    ``reached`` says which. All variants see the same documents.
    """
    guide = guide or guide_rows(trees.guide(trees.sale_tree(spark, sf_dir, setting.depth)))
    chosen = {v: x for v, x in variants_of(spark, setting.drawn(guide)).items() if v in variants}
    tasks = spark.sparkContext.defaultParallelism
    docs = sample_documents(spark, sf_dir, setting, most).select("doc_id", "nodes", F.row_number().over(measures.by_hash("doc_id")).alias("at")).persist()
    have = docs.count()
    seen: dict[str, list[float]] = {v: [] for v in chosen}
    rows, lo, hi = None, 0, first
    while True:
        part = docs.where((F.col("at") > lo) & (F.col("at") <= hi)).repartition(tasks)
        got = events.compare(part, chosen).persist()
        for r in got.select("variant", "micros").collect():
            seen[r["variant"]].append(float(r["micros"]))
        rows = got if rows is None else rows.unionByName(got)
        spans = {v: measures.interval(xs) for v, xs in seen.items()}
        if hi >= have or all(half <= 0.03 * mean for mean, half in spans.values()):
            break
        lo, hi = hi, min(have, 2 * hi)
    out = []
    for r in measures.counter_shares(rows, setting.profiles).collect():
        index, screened = chosen[r["variant"]]
        mean, half = spans[r["variant"]]
        skew = measures.list_profile(index)
        out.append({
            "setting": setting.name, "variant": r["variant"], "ms": mean / 1000, "half_width": half / mean, "reached": half <= 0.03 * mean,
            "all_wildcard": sum(not a.steps for a in index.mains) / setting.profiles, **{k: float(x) for k, x in r.asDict().items() if k != "variant"},
            "longest_list": skew["longest"], "list_cv": skew["cv"], "bytes": measures.index_size(index, screened)["bytes"]})
    docs.unpersist()
    basic = next((x["ms"] for x in out if x["variant"] == "M1"), math.nan)
    for x in out:
        x["speedup"] = measures.speedup(basic, x["ms"])
    return sorted(out, key=lambda x: x["variant"])


def ablation(spark: SparkSession, sf_dir: str, setting: Setting, documents: int = 100) -> list[dict]:
    """Pivot choice (first, greedy, frozen in batches) by list skew, and key policies of the screen by key list skew and survivors."""
    from pathsieve.match import screen
    from pathsieve.paths.steps import compile_query, decompose

    nodes = trees.sale_tree(spark, sf_dir, setting.depth)
    guide = guide_rows(trees.guide(nodes))
    drawn = setting.drawn(guide)
    out = []
    for start in ("first", "balanced"):
        out.append({"what": f"pivot {start}", **measures.list_profile(ix.build(spark, drawn, start))})
    steps = decompose(spark, [compile_query(q, p)[0] for q, p in drawn])
    for batches in (10, 1):
        chosen = ix.choose_pivots_batched(spark, steps, batches).groupBy("tag").agg(F.count(F.lit(1)).alias("n"))
        index = ix.StepIndex(spark, "balanced", "exact", lengths={r["tag"]: r["n"] for r in chosen.collect()})
        out.append({"what": f"pivot batched {batches}", **measures.list_profile(index)})
    index = ix.build(spark, drawn, "balanced")
    frequency = {child: n for _, child, _, n in guide}
    sample = nodes.join(F.broadcast(nodes.select("doc_id").distinct().orderBy(F.xxhash64("doc_id")).limit(documents)), "doc_id", "left_semi")
    for policy in ("balanced", "first", "rarest"):
        lists: dict[str, int] = {}
        for _, key, _ in screen.choose_keys(index, policy, frequency):
            lists[key] = lists.get(key, 0) + 1
        kept = screen.survivors(sample, index, policy, frequency).count()
        out.append({"what": f"key {policy}", "longest": max(lists.values()), "names": len(lists), "survivors": kept / (documents * setting.profiles)})
    return out


def main(argv: list[str]) -> None:
    """``python -m pathsieve.workload.experiments SF_DIR PROFILES MOST_DOCUMENTS [NAME...]``: one JSON line per setting and variant."""
    import json

    from pathsieve.session import local

    sf_dir, profiles, most, names = argv[0], int(argv[1]), int(argv[2]), argv[3:]
    spark = local()
    spark.sparkContext.setLogLevel("ERROR")
    for s in settings(profiles):
        if not names or any(s.name.startswith(n) for n in names):
            for row in timed(spark, sf_dir, s, most=most):
                print(json.dumps({k: round(v, 5) if isinstance(v, float) else v for k, v in row.items()}), flush=True)


if __name__ == "__main__":
    import sys

    main(sys.argv[1:])
