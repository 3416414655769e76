"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

X1 times the four variants document by document under the stopping rule (90 % interval within 3 % of the mean, or the most
documents given); X7 is the path engine over all sale documents, its matches as one list a document.
A query that runs longer than $BENCH_LIMIT seconds (150 by default) is stopped and one that would start later than
$BENCH_TOTAL seconds (360) is not run; both are named in the notes and have no time in ``queries``.
"""

from __future__ import annotations

import json
import os
import sys
import threading
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))


def main() -> None:
    from pyspark.sql import SparkSession

    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.driver.memory", "16g").config("spark.ui.enabled", "false")
        .config("spark.sql.shuffle.partitions", str(2 * int(cpus))).config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate())
    spark.sparkContext.setLogLevel("ERROR")
    from pathsieve.measures import filter_time
    from pathsieve.match.filter import by_label_paths
    from pathsieve.index import build as ix
    from pathsieve.operators import trees
    from pathsieve.plans import queries as P
    from pathsieve.workload import experiments as X
    from pathsieve.workload.queries import queries

    times: dict[str, float] = {}
    notes: dict = {}

    limit, last_start = (float(os.environ.get(k, d)) for k, d in (("BENCH_LIMIT", "150"), ("BENCH_TOTAL", "360")))
    started = time.perf_counter()

    def timed(name: str, make) -> None:
        began = time.perf_counter()
        if began - started > last_start:
            notes.setdefault("not_run", []).append(name)
            return
        over = threading.Event()

        def stop() -> None:
            over.set()
            spark.sparkContext.cancelAllJobs()

        alarm = threading.Timer(limit, stop)
        alarm.start()
        try:
            made = make()
            if made is not None:
                filter_time(made)
            times[name] = round(time.perf_counter() - began, 3)
        except Exception:
            if not over.is_set():
                raise
            notes.setdefault("stopped_at_limit", []).append(name)
        finally:
            alarm.cancel()
        print(name, times.get(name, "stopped"), file=sys.stderr, flush=True)

    def experiment(name: str, profiles: int, theta: float, most: int) -> None:
        rows = X.timed(spark, sf_dir, X.Setting(name, profiles, theta=theta), guide, 160, most)
        for r in rows:
            times[f"{name}_{r['variant']}_ms_per_doc"] = round(r["ms"], 3)
        shown = ("docs", "half_width", "speedup", "matched", "touched", "entered", "screened_in", "step_checks", "promotions", "prefix_checks", "longest_list")
        notes[name] = {r["variant"]: {"reached": r["reached"], **{k: round(r[k], 4) for k in shown}} for r in rows}

    guide = P.schema_guide()
    try:
        from pathsieve.llm import entry as llm
    except ImportError:
        llm = None
    if llm:
        for name in ("op1_quality_crf", "op2_simhash_ball", "op4_lang_zstd", "op5_source_mix", "op6_html_blocks", "op7_secret_ownership", "op8_byte_bpe", "op9_multiset_hash", "op10_digest_index"):
            timed(name, lambda: llm.queries()[name](spark, sf_dir))
    timed("X1u_P10k", lambda: experiment("X1u_P10k", 10_000, 0.0, 640))
    timed("X1s_P10k", lambda: experiment("X1s_P10k", 10_000, 1.0, 640))
    timed("X1u_P100k", lambda: experiment("X1u_P100k", 100_000, 0.0, 320))
    drawn = queries(guide, 10_000, 5)
    timed("X7_paths_all_sales_10k_queries", lambda: by_label_paths(trees.sale_tree(spark, sf_dir, 5), ix.build(spark, drawn, "balanced")))
    timed("match_balanced_screened_sets", lambda: P.matched(trees.order_tree(spark, sf_dir), P.numbered(P.H1), "balanced", True))
    docs = trees.read(spark, sf_dir, "lineitem").count()
    total = sum(v for k, v in times.items() if not k.endswith("ms_per_doc"))
    if (took := times.get("X7_paths_all_sales_10k_queries")):
        notes["docs_per_second_X7"] = round(docs / took)
    print(json.dumps({"metric": "headline queries", "value": round(total, 3), "unit": "sec", "queries": times, "sf": sf_dir.rsplit("sf", 1)[-1], "notes": notes}))


if __name__ == "__main__":
    main()
