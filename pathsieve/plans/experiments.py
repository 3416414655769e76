"""The experiments as queries: counters of the four variants over all sale documents, setting by setting, with SQL oracles.

Query sets are smaller than the published 1,000 to 100,000, which bench.py times; documents are all there are.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathsieve import measures
from pathsieve.index import build as ix
from pathsieve.operators import trees
from pathsieve.plans import interests, oracle
from pathsieve.plans.views import sale_rows_sql, schema_guide
from pathsieve.workload.experiments import Setting, counted

SWEEPS: dict[str, list[Setting]] = {
    "x1_profiles_uniform": [Setting(f"P{p}", p) for p in (50, 200)],
    "x1_profiles_skewed": [Setting(f"P{p}", p, theta=1.0) for p in (50, 200)],
    "x2_depth_uniform": [Setting(f"D{d}", 100, d) for d in (1, 2, 5, 8, 10)],
    "x2_depth_skewed": [Setting(f"D{d}", 100, d, theta=1.0) for d in (1, 2, 5, 8, 10)],
    "x3_wildcards": [Setting(f"W{w}", 100, 6, w / 100) for w in (20, 40, 60, 80)],
    "x4_filter_level": [Setting(f"F{f}", 100, 6, filter_level=f, dummy_pct=10) for f in (0, 1, 2, 3)],
    "x4_selectivity": [Setting(f"S{s}", 100, 6, filter_level=2, dummy_pct=s) for s in (1, 10, 50, 100)],
}


def sweep(settings: list[Setting]):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return reduce(DataFrame.unionByName, (counted(spark, sf_dir, s, schema_guide(s.depth)) for s in settings))
    return run


def sweep_sql(settings: list[Setting]) -> str:
    parts = []
    for s in settings:
        nodes = trees.flatten(trees.sale_spec(s.depth), s.depth)
        marked = trees.dummy_test(s.dummy_pct, "doc_id", "pre") if s.dummy_pct else "false"
        parts.append(f"SELECT '{s.name}' AS setting, * FROM ({oracle.counters_sql(sale_rows_sql(nodes), s.drawn(schema_guide(s.depth)), marked)})")
    return " UNION ALL ".join(parts)


DEPTHS = (1, 2, 3, 4, 6, 8, 10)
DRAWN = 300


def x5_mean_depths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean depth of documents and of queries (uniform, skewed) by the depth asked for."""
    out = []
    for d in DEPTHS:
        deep = trees.sale_tree(spark, sf_dir, d).groupBy("doc_id").agg(F.max("level").alias("level")).agg(F.avg("level").alias("documents"))
        of = {t: measures.mean_query_depth(ix.build(spark, Setting("", DRAWN, d, theta=t).drawn(schema_guide(d)))) for t in (0.0, 1.0)}
        out.append(deep.select(F.lit(d).alias("depth"), F.round("documents", 6).alias("documents"), *(F.round(F.lit(of[t]), 6).alias(n) for t, n in ((0.0, "uniform"), (1.0, "skewed")))))
    return reduce(DataFrame.unionByName, out)


def mean_depths_sql() -> str:
    parts = []
    for d in DEPTHS:
        paths = {t: ", ".join(f"('{p}')" for _, p in Setting("", DRAWN, d, theta=t).drawn(schema_guide(d))) for t in (0.0, 1.0)}
        mean = lambda t: f"(SELECT round(avg(len(regexp_extract_all(p, '[^/]+'))), 6) FROM (VALUES {paths[t]}) q(p))"
        parts.append(
            f"SELECT {d} AS depth, (SELECT round(avg(deep), 6) FROM ({sale_rows_sql(trees.flatten(trees.sale_spec(d), d))} SELECT doc_id, max(len(string_split(label_path, '/')) - 1) AS deep FROM np GROUP BY 1)) AS documents, "
            f"{mean(0.0)} AS uniform, {mean(1.0)} AS skewed")
    return " UNION ALL ".join(parts)


ASKED = {"lines": interests.LINES, "orders": interests.ORDERS}


def list_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Length and skew of the live lists of the queries that lines and orders give, by start policy."""
    rows = []
    for asked, forms in ASKED.items():
        queries = interests.paths(spark, sf_dir, forms)
        for start in ("first", "balanced"):
            p = measures.list_profile(ix.build(spark, queries, start))
            rows.append((asked, start, p["names"], p["longest"], *(round(float(p[k]), 6) for k in ("mean", "p50", "p95", "p99", "cv", "gini"))))
    return spark.createDataFrame(rows, "asked string, start string, names int, longest int, mean double, p50 double, p95 double, p99 double, cv double, gini double")


def list_profiles_sql() -> str:
    parts = []
    for asked, forms in ASKED.items():
        for start in ("first", "balanced"):
            parts.append(f"""SELECT '{asked}' AS asked, '{start}' AS start, count(*)::INT AS names, max(n)::INT AS longest, round(avg(n), 6) AS mean,
              {', '.join(f"list_sort(list(n))[least(count(*), floor({q} * count(*)) + 1)::INT]::DOUBLE AS {c}" for c, q in (("p50", 0.5), ("p95", 0.95), ("p99", 0.99)))},
              round(stddev_pop(n) / avg(n), 6) AS cv, round(sum((2 * r - c - 1) * n) / (any_value(c) * sum(n)), 6) AS gini
              FROM (SELECT n, row_number() OVER (ORDER BY n) AS r, count(*) OVER () AS c FROM (SELECT tag, n::DOUBLE AS n FROM ({interests.lengths_sql(forms, start == 'balanced')})))""")
    return " UNION ALL ".join(parts)


def registry() -> tuple[dict, dict]:
    q = {name: sweep(s) for name, s in SWEEPS.items()}
    o = {name: sweep_sql(s) for name, s in SWEEPS.items()}
    q["x5_mean_depths"], o["x5_mean_depths"] = x5_mean_depths, mean_depths_sql()
    q["measure_list_profile"], o["measure_list_profile"] = list_profiles, list_profiles_sql()
    return q, o
