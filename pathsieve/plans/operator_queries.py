"""Operators around the filter, each as a query that a user of it asks, with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pathsieve.baselines import by_regex
from pathsieve.functions import surface
from pathsieve.index import build as ix
from pathsieve.operators import trees
from pathsieve.operators.asof import as_of, interval_join
from pathsieve.plans import queries as P
from pathsieve.plans import views
from pathsieve.shred import markup

read = trees.read


def sql(text: str, *tables: str):
    """A query written in the dialect that both engines share."""
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return spark.sql(text.format(**{t: "{" + t + "}" for t in tables}), **{t: read(spark, sf_dir, t) for t in tables})
    return run


def shared(text: str, *tables: str):
    return sql(text, *tables), text.format(**{t: t for t in tables})


def op_tokens(spark, sf_dir):
    words = read(spark, sf_dir, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit(r"<([a-z][a-z0-9]*)"), F.lit(1))).alias("tag"))
    return words.groupBy("page_id", "tag").agg(F.count(F.lit(1)).alias("n"))


def op_url_parts(spark, sf_dir):
    return read(spark, sf_dir, "pages").select(
        "page_id", F.expr("parse_url(url, 'HOST')").alias("host"), (F.size(F.split(F.expr("parse_url(url, 'PATH')"), "/")) - 1).alias("depth"), F.url_decode(F.expr("parse_url(url, 'PROTOCOL')")).alias("scheme"))


def op_attr_values(spark, sf_dir):
    return markup.page_tree(spark, sf_dir).where("tag = 'a'").select("doc_id", F.col("attrs")["href"].alias("href"))


def op_join_range(spark, sf_dir):
    """Ancestor and descendant counts per name pair of the pages: an equality join on the document with the interval as residue."""
    n = markup.page_tree(spark, sf_dir).select("doc_id", "pre", "fin", "tag")
    a, d = n.alias("a"), n.alias("d")
    met = a.join(d, (F.col("a.doc_id") == F.col("d.doc_id")) & (F.col("a.pre") < F.col("d.pre")) & (F.col("d.pre") < F.col("a.fin")))
    return met.groupBy(F.col("a.tag").alias("above"), F.col("d.tag").alias("below")).agg(F.count(F.lit(1)).alias("n"))


RANGE_SQL = P.PAGE_HEAD + """, s AS (SELECT string_split(label_path, '/')[2:] AS s FROM np), p AS (SELECT unnest(s[:len(s) - 1]) AS above, s[-1] AS below FROM s)
  SELECT above, below, count(*) AS n FROM p GROUP BY ALL"""


def op_join_interval(spark, sf_dir):
    e = read(spark, sf_dir, "events")
    return interval_join(e.where("event_type = 'error'").select("user_id", "ts", F.col("event_id").alias("error_id")), e.select("user_id", "ts", "event_id"), "user_id", "ts", "10 minutes")


def op_join_asof(spark, sf_dir):
    """The profile-set version in force at each event: versions are the first event of each day."""
    e = read(spark, sf_dir, "events")
    versions = e.groupBy(F.to_date("ts").alias("day")).agg(F.min("ts").alias("valid_from"), F.min_by("event_id", "ts").alias("version"))
    return as_of(e.select("event_id", "ts"), versions.select("valid_from", "version"), "ts", "valid_from").select("event_id", "version")


def op_cross_profiles(spark, sf_dir):
    """A stated, small query set as one column each over label paths: no pair of document and query is formed."""
    return by_regex(trees.order_tree(spark, sf_dir), ix.build(spark, P.numbered(P.H1)))


def op_agg_tags(spark, sf_dir):
    return trees.sale_tree(spark, sf_dir, 5).groupBy("tag", "level").agg(F.count(F.lit(1)).alias("n"))


def op_agg_distinct(spark, sf_dir):
    return trees.sale_tree(spark, sf_dir, 5).groupBy("doc_id").agg(F.count_distinct("tag").alias("names")).groupBy("names").agg(F.count(F.lit(1)).alias("docs"))


def op_agg_approx(spark, sf_dir):
    """Users per event type, exactly and by a sketch whose error is held to five times its deviation."""
    got = read(spark, sf_dir, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("about"), F.count_distinct("user_id").alias("users"))
    return got.select("event_type", "users", (F.abs(F.col("about") - F.col("users")) <= 1 + 0.1 * F.col("users")).alias("near"))


def _h1_by_order(spark, sf_dir):
    o = read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("doc_id"), "o_orderstatus", F.year("o_orderdate").alias("y"), "o_custkey", "o_totalprice")
    return P.h1_matches(spark, sf_dir).join(o, "doc_id")


_H1_SQL = f"m AS ({P.by_conditions(P.H1)}), h AS (SELECT query_id, o_orderstatus, year(o_orderdate)::INT AS y, o_custkey, o_totalprice, doc_id FROM m JOIN orders ON o_orderkey = doc_id)"


def _filled(df: DataFrame) -> DataFrame:
    """Totals are marked by 'all' and -1; the grouping columns themselves hold no nulls."""
    return df.na.fill("all", ["o_orderstatus"]).na.fill(-1, [c for c in ("query_id", "y") if c in df.columns])


def op_rollup(spark, sf_dir):
    return _filled(_h1_by_order(spark, sf_dir).rollup("query_id", "o_orderstatus").agg(F.count(F.lit(1)).alias("n")))


def op_cube(spark, sf_dir):
    return _filled(_h1_by_order(spark, sf_dir).cube("o_orderstatus", "y").agg(F.count(F.lit(1)).alias("n")))


def op_grouping_sets(spark, sf_dir):
    return _filled(spark.sql("SELECT query_id, o_orderstatus, y, count(*) AS n FROM {h} GROUP BY GROUPING SETS ((query_id), (o_orderstatus, y), ())", h=_h1_by_order(spark, sf_dir)))


def op_pivot(spark, sf_dir):
    e = read(spark, sf_dir, "events")
    return e.groupBy("user_id").pivot("event_type", ["click", "error", "purchase", "signup", "view"]).agg(F.count(F.lit(1))).na.fill(0)


def op_window_level(spark, sf_dir):
    """The running level of the markup events, per level how many opens (strict reading of trees written out)."""
    body = markup.to_markup(trees.order_tree(spark, sf_dir, depth=3))
    return markup.events(body).where("kind = 'open'").groupBy("level", "tag").agg(F.count(F.lit(1)).alias("n"))


def op_window_rank(spark, sf_dir):
    lengths = trees.sale_tree(spark, sf_dir, 5).groupBy("level", "tag").agg(F.count(F.lit(1)).alias("n"))
    return lengths.withColumn("place", F.dense_rank().over(Window.partitionBy("level").orderBy(F.desc("n")))).where("place <= 3")


def op_topk_docs(spark, sf_dir):
    rows = _h1_by_order(spark, sf_dir).where("query_id = 1").withColumn("place", F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "doc_id")))
    return rows.where("place <= 3").select("o_custkey", "doc_id", "place")


def _of(spark, sf_dir, k: int):
    return P.h1_matches(spark, sf_dir).where(F.col("query_id") == k).select("doc_id")


def op_union(spark, sf_dir):
    return _of(spark, sf_dir, 0).union(_of(spark, sf_dir, 2)).distinct()


def op_intersect(spark, sf_dir):
    return _of(spark, sf_dir, 1).intersect(_of(spark, sf_dir, 2))


def op_except(spark, sf_dir):
    return _of(spark, sf_dir, 1).exceptAll(_of(spark, sf_dir, 2))


def op_array_contains_all(spark, sf_dir):
    from pathsieve.match.screen import occurrences

    occ = occurrences(trees.sale_tree(spark, sf_dir, 5))
    return occ.where(F.size(F.array_except(F.array(F.lit("PROMO"), F.lit("ASIA")), "tags")) == 0).select("doc_id")


def op_array_hof(spark, sf_dir):
    """Depth of every page's tag sequence by a fold: plus one on an open tag, minus one on a close tag, the greatest seen."""
    tags = F.regexp_extract_all(F.regexp_replace("html", r"(?s)<!.*?>", ""), F.lit(r"<(/?)[a-z]"), F.lit(1))
    depth = F.aggregate(tags, F.struct(F.lit(0).alias("d"), F.lit(0).alias("m")), lambda s, t: F.struct(
        (s["d"] + F.when(t == "", 1).otherwise(-1)).alias("d"), F.greatest(s["m"], s["d"] + F.when(t == "", 1).otherwise(-1)).alias("m")), lambda s: s["m"])
    return read(spark, sf_dir, "pages").select("page_id", depth.alias("deepest"))


HOF_SQL = r"""WITH t AS (SELECT page_id, regexp_extract_all(regexp_replace(html, '<!.*?>', '', 'gs'), '<(/?)[a-z]', 1) AS ts FROM pages), u AS (SELECT page_id, unnest(ts) AS t, generate_subscripts(ts, 1) AS i FROM t),
  r AS (SELECT page_id, sum(CASE WHEN t = '' THEN 1 ELSE -1 END) OVER (PARTITION BY page_id ORDER BY i) AS d FROM u) SELECT page_id, greatest(0, max(d))::INT AS deepest FROM r GROUP BY 1"""


def op_map_attrs(spark, sf_dir):
    line = trees.order_tree(spark, sf_dir, depth=2).where("tag = 'line'")
    return line.groupBy(F.col("attrs")["flag"].alias("flag"), F.col("attrs")["status"].alias("status")).agg(F.count(F.lit(1)).alias("n"))


def op_json_props(spark, sf_dir):
    return read(spark, sf_dir, "events").select(F.from_json("props", "k int")["k"].alias("k")).groupBy("k").agg(F.count(F.lit(1)).alias("n"))


def op_math_zipf(spark, sf_dir):
    """Weights 1 / r of the sale tree's names by document frequency, with cumulative shares (one row a name)."""
    freq = trees.sale_tree(spark, sf_dir, 3).groupBy("tag").agg(F.count_distinct("doc_id").alias("docs"))
    w = Window.orderBy(F.desc("docs"), "tag")
    ranked = freq.withColumn("r", F.row_number().over(w)).withColumn("weight", 1 / F.col("r"))
    return ranked.select("tag", "r", F.round("weight", 9).alias("weight"), F.round(F.sum("weight").over(w) / F.sum("weight").over(Window.partitionBy()), 6).alias("upto"))


def op_window_tumbling(spark, sf_dir):
    return read(spark, sf_dir, "events").groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("started"), "event_type", "n")


def op_window_sliding(spark, sf_dir):
    return read(spark, sf_dir, "events").groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("started"), "n")


def op_session(spark, sf_dir):
    return read(spark, sf_dir, "events").groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("began"), "n")


def op_dedup_versions(spark, sf_dir):
    """The newest event of a user and type, as the newest version of a document."""
    e = read(spark, sf_dir, "events")
    return e.groupBy("user_id", "event_type").agg(F.max_by("event_id", F.struct("ts", "event_id")).alias("event_id"))


def op_cte_recursive(spark, sf_dir):
    """How many elements lie on each level, walking from the roots along parents."""
    n = trees.thread_tree(spark, sf_dir).select("doc_id", "pre", "parent")
    return spark.sql("WITH RECURSIVE up(doc_id, pre, lv) AS (SELECT doc_id, pre, 1 FROM {n} WHERE parent = -1 UNION ALL SELECT n2.doc_id, n2.pre, lv + 1 FROM up JOIN {n} n2 ON n2.doc_id = up.doc_id AND n2.parent = up.pre) SELECT lv, count(*) AS n FROM up GROUP BY lv", n=n)


def op_udtf_sieve(spark, sf_dir):
    """The SQL surface: a table function over documents and a registered profile set."""
    surface.register(spark, "orders_h1", ix.build(spark, P.numbered(P.H1), "balanced"))
    surface.documents(trees.order_tree(spark, sf_dir)).createOrReplaceTempView("sieve_docs")
    return spark.sql("SELECT doc_id, query_id FROM sieve_docs, LATERAL sieve(doc_id, nodes_json, 'orders_h1')")


def op_pandas_udf(spark, sf_dir):
    """Repair of one text at a time as a scalar function: the number of elements of each page."""
    return read(spark, sf_dir, "pages").select("page_id", surface.element_count("html").alias("n"))


def op_path_match(spark, sf_dir):
    body = markup.to_markup(trees.order_tree(spark, sf_dir))
    return body.where(surface.path_match("body", "/order/line[item//Brand_11]/vendor//ASIA")).select("doc_id")


def registry() -> tuple[dict, dict]:
    q: dict = {}
    o: dict = {}

    def add(name, query, oracle=None):
        q[name] = query
        if oracle:
            o[name] = oracle

    for name, (query, oracle) in {
        "op_scan_pages": shared("SELECT page_id, url FROM {pages} WHERE url LIKE 'https://%'", "pages"),
        "op_scan_orders": shared("SELECT o_orderkey, o_totalprice FROM {orders} WHERE o_orderstatus = 'F' AND o_orderdate >= TIMESTAMP '1998-01-01' AND o_orderdate < TIMESTAMP '1999-01-01'", "orders"),
        "op_join_inner": shared("SELECT p_type, count(*) AS n FROM {lineitem} JOIN {part} ON l_partkey = p_partkey GROUP BY p_type", "lineitem", "part"),
        "op_join_left": shared("SELECT o_orderkey, count(l_orderkey) AS n FROM {orders} LEFT JOIN {lineitem} ON o_orderkey = l_orderkey GROUP BY o_orderkey", "orders", "lineitem"),
        "op_join_full": shared("SELECT coalesce(d.doc_id, l.doc_id) AS doc_id, coalesce(l.quality, -1) AS quality FROM {documents} d FULL OUTER JOIN {labels} l ON d.doc_id = l.doc_id", "documents", "labels"),
        "op_join_semi": shared("SELECT o_orderkey FROM {orders} WHERE EXISTS (SELECT 1 FROM {lineitem} WHERE l_orderkey = o_orderkey AND l_returnflag = 'R')", "orders", "lineitem"),
        "op_join_anti": shared("SELECT o_orderkey FROM {orders} WHERE NOT EXISTS (SELECT 1 FROM {lineitem} WHERE l_orderkey = o_orderkey AND l_returnflag = 'R')", "orders", "lineitem"),
        "op_window_frame": shared("SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 6 PRECEDING AND CURRENT ROW), 6) AS mean7 FROM {events}", "events"),
        "op_sort_limit": shared("SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 10", "orders"),
        "op_dates": shared("SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n FROM {orders} GROUP BY year(o_orderdate), month(o_orderdate)", "orders"),
        "op_case_null": shared("SELECT d.doc_id AS doc_id, CASE WHEN l.doc_id IS NULL THEN 'unlabelled' WHEN quality = 1 THEN 'good' ELSE 'bad' END AS verdict FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id", "documents", "labels"),
        "op_subquery_exists": shared("SELECT c_custkey FROM {customer} WHERE EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_orderstatus = 'P')", "customer", "orders"),
        "op_subquery_scalar": shared("SELECT o_orderkey FROM {orders} WHERE o_totalprice > (SELECT avg(o_totalprice) FROM {orders})", "orders"),
    }.items():
        add(name, query, oracle)
    add("op_window_lag", sql("SELECT event_id, coalesce(unix_micros(cast(ts AS timestamp)) - unix_micros(cast(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS timestamp)), -1) AS gap FROM {events}", "events"),
        "SELECT event_id, coalesce(epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)), -1) AS gap FROM events")
    add("op_tokens", op_tokens, "SELECT page_id, tag, count(*) AS n FROM (SELECT page_id, unnest(regexp_extract_all(html, '<([a-z][a-z0-9]*)', 1)) AS tag FROM pages) GROUP BY ALL")
    add("op_url_parts", op_url_parts, "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, (len(string_split(regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1), '/')) - 1)::INT AS depth, regexp_extract(url, '^([a-z]+)://', 1) AS scheme FROM pages")
    add("op_attr_values", op_attr_values, "SELECT page_id AS doc_id, unnest(regexp_extract_all(html, '<a href=\"([^\"]*)\"', 1)) AS href FROM pages")
    add("op_join_range", op_join_range, RANGE_SQL)
    add("op_join_interval", op_join_interval, "SELECT a.user_id, a.event_id AS error_id, b.event_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'error' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")
    add("op_join_asof", op_join_asof, "WITH v AS (SELECT min(ts) AS valid_from, arg_min(event_id, ts) AS version FROM events GROUP BY ts::DATE) SELECT event_id, version FROM events ASOF JOIN v ON ts >= valid_from")
    add("op_cross_profiles", op_cross_profiles, P.by_conditions(P.H1))
    add("op_agg_tags", op_agg_tags, f"{views.sale_paths(5)}, s AS (SELECT string_split(label_path, '/') AS s FROM np) SELECT s[-1] AS tag, (len(s) - 1)::INT AS level, count(*) AS n FROM s GROUP BY ALL")
    add("op_agg_distinct", op_agg_distinct, f"{views.sale_paths(5)}, c AS (SELECT doc_id, count(DISTINCT string_split(label_path, '/')[-1]) AS names FROM np GROUP BY 1) SELECT names, count(*) AS docs FROM c GROUP BY 1")
    add("op_agg_approx", op_agg_approx, "SELECT event_type, count(DISTINCT user_id) AS users, true AS near FROM events GROUP BY 1")
    add("op_rollup", op_rollup, f"WITH {_H1_SQL} SELECT coalesce(query_id, -1) AS query_id, coalesce(o_orderstatus, 'all') AS o_orderstatus, count(*) AS n FROM h GROUP BY ROLLUP (query_id, o_orderstatus)")
    add("op_cube", op_cube, f"WITH {_H1_SQL} SELECT coalesce(o_orderstatus, 'all') AS o_orderstatus, coalesce(y, -1) AS y, count(*) AS n FROM h GROUP BY CUBE (o_orderstatus, y)")
    add("op_grouping_sets", op_grouping_sets, f"WITH {_H1_SQL} SELECT coalesce(query_id, -1) AS query_id, coalesce(o_orderstatus, 'all') AS o_orderstatus, coalesce(y, -1) AS y, count(*) AS n FROM h GROUP BY GROUPING SETS ((query_id), (o_orderstatus, y), ())")
    add("op_pivot", op_pivot, "SELECT user_id, " + ", ".join(f"count(*) FILTER (event_type = '{t}') AS {t}" for t in ("click", "error", "purchase", "signup", "view")) + " FROM events GROUP BY 1")
    add("op_window_level", op_window_level, f"{views.order_paths(3)} SELECT (len(string_split(label_path, '/')) - 1)::INT AS level, string_split(label_path, '/')[-1] AS tag, count(*) AS n FROM np GROUP BY ALL")
    add("op_window_rank", op_window_rank, f"{views.sale_paths(5)}, s AS (SELECT string_split(label_path, '/') AS s FROM np), c AS (SELECT s[-1] AS tag, (len(s) - 1)::INT AS level, count(*) AS n FROM s GROUP BY ALL), r AS (SELECT *, dense_rank() OVER (PARTITION BY level ORDER BY n DESC)::INT AS place FROM c) SELECT * FROM r WHERE place <= 3")
    add("op_topk_docs", op_topk_docs, f"WITH {_H1_SQL}, r AS (SELECT o_custkey, doc_id, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, doc_id)::INT AS place FROM h WHERE query_id = 1) SELECT * FROM r WHERE place <= 3")
    of = lambda k: f"SELECT DISTINCT o_orderkey AS doc_id FROM ord WHERE {P.H1[k][1]}"
    for name, query, word, ks in (("op_union", op_union, "UNION", (0, 2)), ("op_intersect", op_intersect, "INTERSECT", (1, 2)), ("op_except", op_except, "EXCEPT", (1, 2))):
        add(name, query, f"WITH {views.ORDER_ROWS} {of(ks[0])} {word} {of(ks[1])}")
    add("op_array_contains_all", op_array_contains_all, f"WITH {views.ROWS} SELECT sale_id AS doc_id FROM sale WHERE p_type = 'PROMO' AND (c_region = 'ASIA' OR s_region = 'ASIA')")
    add("op_array_hof", op_array_hof, HOF_SQL)
    add("op_map_attrs", op_map_attrs, "SELECT l_returnflag AS flag, l_linestatus AS status, count(*) AS n FROM lineitem GROUP BY ALL")
    add("op_json_props", op_json_props, "SELECT (props->>'k')::INT AS k, count(*) AS n FROM events GROUP BY 1")
    add("op_math_zipf", op_math_zipf, f"{views.sale_paths(3)}, f AS (SELECT string_split(label_path, '/')[-1] AS tag, count(DISTINCT doc_id) AS docs FROM np GROUP BY 1), r AS (SELECT tag, docs, row_number() OVER (ORDER BY docs DESC, tag)::INT AS r FROM f) SELECT tag, r, round(1.0 / r, 9) AS weight, round(sum(1.0::DOUBLE / r) OVER (ORDER BY r) / sum(1.0::DOUBLE / r) OVER (), 6) AS upto FROM r")
    add("op_window_tumbling", op_window_tumbling, "SELECT date_trunc('hour', ts) AS started, event_type, count(*) AS n FROM events GROUP BY ALL")
    add("op_window_sliding", op_window_sliding, "WITH h AS (SELECT date_trunc('hour', ts) AS h FROM events), e AS (SELECT h FROM h UNION ALL SELECT h - INTERVAL 1 HOUR FROM h) SELECT h AS started, count(*) AS n FROM e GROUP BY 1")
    add("op_session", op_session, f"WITH {P.SESSION_ROWS} SELECT user_id, began, n FROM d")
    add("op_dedup_versions", op_dedup_versions, "SELECT user_id, event_type, arg_max(event_id, (ts, event_id)) AS event_id FROM events GROUP BY ALL")
    add("op_cte_recursive", op_cte_recursive, f"{P.THREAD_HEAD} SELECT (len(string_split(label_path, '/')) - 1)::INT AS lv, count(*) AS n FROM np GROUP BY 1")
    add("op_udtf_sieve", op_udtf_sieve, P.by_conditions(P.H1))
    add("op_pandas_udf", op_pandas_udf, P.PAGE_TAGS_SQL.rsplit("SELECT tag", 1)[0] + "SELECT page_id, count(*)::INT AS n FROM t GROUP BY 1")
    add("op_path_match", op_path_match, f"WITH {views.ORDER_ROWS} SELECT DISTINCT o_orderkey AS doc_id FROM ord WHERE {P.H5[0][1]}")
    return q, o
