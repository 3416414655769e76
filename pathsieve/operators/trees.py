"""Trees built from the given tables, as node rows, without parsing text.

A node row is (doc_id, pre, fin, level, parent, tag, attrs, text, label_path). Trees of fixed shape are declared as
nested ``N`` specs; numbering, depth cut and label paths are worked out when the plan is built, so a document is one
``inline`` of structs over a joined row and no window or further shuffle is needed.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathsieve.match.ways import marks_sql, twigs_of
from pathsieve.session import ship
from pathsieve.sizes import BROADCAST_BYTES

NODE_SCHEMA = "doc_id long, pre int, fin int, level int, parent int, tag string, attrs map<string,string>, text string, label_path string"


@dataclass
class N:
    """A node: SQL expressions for its name, text and attributes, and its children."""

    tag: str
    text: str = "CAST(NULL AS STRING)"
    attrs: dict[str, str] = field(default_factory=dict)
    children: list[N] = field(default_factory=list)


def lit(name: str) -> str:
    return f"'{name}'"


def flatten(root: N, depth: int, start: int = 0, level: int = 1, parent: int = -1, path: str = "''") -> list[dict]:
    """Nodes in order with their numbers; nodes deeper than ``depth`` are cut off."""
    here = f"concat({path}, '/', {root.tag})"
    me = {"pre": start, "level": level, "parent": parent, "tag": root.tag, "text": root.text, "attrs": root.attrs, "path": here}
    out, at = [me], start + 1
    if level < depth:
        for c in root.children:
            below = flatten(c, depth, at, level + 1, start, here)
            out += below
            at += len(below)
    me["fin"] = at
    return out


def dummy_test(pct: int, key: str, pre: str) -> str:
    """A fixed pseudo-random share of elements, by integer arithmetic that any engine repeats."""
    return f"(({key}) % 9973 * 7919 + ({pre}) * 104729) % 100 < {pct}"


def struct_sql(n: dict, base: str, key: str, dummy_pct: int) -> str:
    """One node as a SQL struct; ``base`` is added to its numbers (0 or a SQL expression)."""
    shift = lambda v: f"CAST({base} + {v} AS INT)" if base != "0" else f"{v}"
    pairs = ", ".join(f"'{k}', {v}" for k, v in n["attrs"].items())
    attrs = f"map({pairs})" if pairs else "CAST(NULL AS MAP<STRING,STRING>)"
    if dummy_pct:
        marked = f"map({pairs + ', ' if pairs else ''}'dummy', '1')"
        attrs = f"IF({dummy_test(dummy_pct, key, shift(n['pre']))}, {marked}, {attrs})"
    return (
        f"named_struct('pre', {shift(n['pre'])}, 'fin', {shift(n['fin'])}, 'level', {n['level']}, 'parent', "
        f"{shift(n['parent']) if n['parent'] >= 0 else -1}, 'tag', {n['tag']}, 'attrs', {attrs}, 'text', {n['text']}, 'label_path', {n['path']})"
    )


def document_sql(n: dict, key: str, dummy_pct: int, tests: list | None = None) -> str:
    """One node as the event engine takes it: no parent and label path, attributes as entries.

    With ``tests``, the filters that will ever be asked, their outcome stands in ``marks`` in place of attributes and text.
    """
    if tests is not None:
        attrs = {**n["attrs"], **({"dummy": f"IF({dummy_test(dummy_pct, key, str(n['pre']))}, '1', NULL)"} if dummy_pct else {})}
        marks = marks_sql(tests, n["tag"], lambda name: f"({attrs.get(name, 'CAST(NULL AS STRING)')})", f"({n['text']})")
        return f"named_struct('level', {n['level']}, 'tag', {n['tag']}, 'marks', {marks})"
    entry = lambda k, v: f"named_struct('key', '{k}', 'value', {v})"
    held = [entry(k, v) for k, v in n["attrs"].items()]
    attrs = f"array({', '.join(held)})" if held else "CAST(NULL AS ARRAY<STRUCT<key: STRING, value: STRING>>)"
    if dummy_pct:
        marked = "array({})".format(", ".join([*held, entry("dummy", "'1'")]))
        attrs = f"IF({dummy_test(dummy_pct, key, str(n['pre']))}, {marked}, {attrs})"
    return f"named_struct('pre', {n['pre']}, 'fin', {n['fin']}, 'level', {n['level']}, 'tag', {n['tag']}, 'attrs', {attrs}, 'text', {n['text']})"


def inlined(rows: DataFrame, doc_id: str, nodes: list[dict], base: str = "0", key: str = "0", dummy_pct: int = 0) -> DataFrame:
    parts = ", ".join(struct_sql(n, base, key, dummy_pct) for n in nodes)
    return rows.selectExpr(f"CAST({doc_id} AS BIGINT) AS doc_id", f"inline(array({parts}))")


# -- the star schema's trees -------------------------------------------------------------------------------------

YEAR, MONTH = "concat('Y', year({0}))", "concat('M', month({0}))"
PRIORITY = "concat('P', substr(o_orderpriority, 1, 1))"


def _word(k: int) -> str:
    return f"split(p_name, ' ')[{k}]"


def item_spec(depth: int, level: int, prefix: str = "") -> N:
    """The part below a line; behind its fourth level related parts follow until the depth is reached."""
    brand = f"replace({prefix}p_brand, '#', '_')"
    words = [f"split({prefix}p_name, ' ')[{k}]" for k in (0, 1)]
    item = N(lit("item"), children=[N(f"replace({prefix}p_type, ' ', '_')", children=[N(brand, children=[N(words[0], children=[N(words[1])])])])])
    if depth > 7 and level + 1 < depth and not prefix:
        item.children.append(N(lit("related"), children=[item_spec(depth, level + 2, "r_")]))
    return item


def sale_spec(depth: int) -> N:
    nation = lambda who: N(f"{who}_nation", children=[N(f"replace({who}_region, ' ', '_')")])
    return N(lit("sale"), children=[
        N(lit("placed"), children=[
            N(YEAR.format("o_orderdate"), children=[N(MONTH.format("o_orderdate"))]), N(lit("urgency"), children=[N(PRIORITY)])]),
        N(lit("buyer"), children=[
            N("replace(c_mktsegment, ' ', '_')", children=[nation("c")]), N(lit("balance"), "CAST(CAST(c_acctbal AS DECIMAL(18,2)) AS STRING)")]),
        N(lit("line"), attrs={"flag": "l_returnflag", "status": "l_linestatus"}, children=[
            N(lit("qty"), "CAST(CAST(l_quantity AS BIGINT) AS STRING)"), N(lit("price"), "CAST(CAST(l_extendedprice AS DECIMAL(18,2)) AS STRING)"),
            N(lit("shipped"), children=[N(YEAR.format("l_shipdate"), children=[N(MONTH.format("l_shipdate"))])]),
            N(lit("vendor"), children=[nation("s")]), item_spec(depth, 3)])])


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def _places(spark: SparkSession, sf_dir: str, who: str) -> DataFrame:
    """nation key, nation and region names with a prefix; the join of two tables of fixed size."""
    nation, region = read(spark, sf_dir, "nation"), read(spark, sf_dir, "region")
    return nation.join(region, nation["n_regionkey"] == region["r_regionkey"]).selectExpr(
        f"n_nationkey AS {who}_nationkey2", f"n_name AS {who}_nation", f"r_name AS {who}_region")


LINE_ORDER = "l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_shipdate, l_discount, l_tax"


def order_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items with their rank ``n`` in the order under a total ordering (line keys repeat)."""
    return read(spark, sf_dir, "lineitem").selectExpr("*", f"row_number() OVER (PARTITION BY l_orderkey ORDER BY {LINE_ORDER}) AS n")


def near(df: DataFrame, row_bytes: int) -> DataFrame:
    """A side of a join by its key: broadcast while its rows, of about so many bytes in a hash table, stay within half the bound."""
    return F.broadcast(df) if df.count() * row_bytes <= BROADCAST_BYTES // 2 else df


def early(df: DataFrame, made: dict[str, str] | None) -> DataFrame:
    """``df`` with those columns of ``made`` (name: expression) that its own columns suffice for: a table has fewer rows than what is joined from it."""
    fit = {name: F.expr(sql) for name, sql in (made or {}).items() if name not in df.columns and _columns(sql) <= set(df.columns)}
    return df.withColumns(fit) if fit else df


def _columns(sql: str) -> set[str]:
    """The columns of the given tables that an expression names: a letter, or what stands before an underscore, and no call."""
    return set(re.findall(r"\b(?:[a-z]\w*_\w+|n)\b(?!\()", re.sub(r"'(?:\\.|[^'\\])*'", "", sql)))


def sale_rows(spark: SparkSession, sf_dir: str, related: bool = True, numbered: bool = True, made: dict[str, str] | None = None) -> DataFrame:
    """One joined row per line item with all that a sale tree needs; ``related`` parts and the rank ``n`` only where they are asked for.

    Lines are shuffled once, by order; orders have met their customers before, and suppliers and parts are broadcast within a bound.
    ``made`` are further columns (name: expression), each worked out on the first table that has what it takes.
    """
    orders = orders_of_customers(spark, sf_dir, made=made)
    supplier = read(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey").join(_places(spark, sf_dir, "s"), _on("s_nationkey", "s_nationkey2"))
    part = read(spark, sf_dir, "part").select("p_partkey", "p_name", "p_brand", "p_type")
    left = {name: sql for name, sql in (made or {}).items() if name not in orders.columns}
    supplier = early(supplier, left)
    if not related:
        part = early(part, left)
    lines = order_lines(spark, sf_dir) if numbered else read(spark, sf_dir, "lineitem")
    rows = lines.join(orders, _on("l_orderkey", "o_orderkey")).join(near(supplier, 100), _on("l_suppkey", "s_suppkey"))
    if not related:
        rows = rows.join(near(part, 100), _on("l_partkey", "p_partkey"))
    else:
        n_parts = part.count()
        others = part.selectExpr("p_partkey AS r_partkey", "p_name AS r_p_name", "p_brand AS r_p_brand", "p_type AS r_p_type")
        part = part.selectExpr("*", f"(7 * p_partkey + 1) % {max(1, n_parts)} AS next_part")
        rows = rows.join(part, _on("l_partkey", "p_partkey")).join(others, _on("next_part", "r_partkey"), "left")
    return early(rows.selectExpr("*", "l_orderkey * 1000 + n AS sale_id") if numbered else rows, made)


def orders_of_customers(spark: SparkSession, sf_dir: str, how: str = "inner", made: dict[str, str] | None = None) -> DataFrame:
    customer = read(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_acctbal", "c_mktsegment").join(
        _places(spark, sf_dir, "c"), _on("c_nationkey", "c_nationkey2"))
    if how == "inner":  # of a missing customer the names are missing, but not the twig
        customer = early(customer, made)
    return early(read(spark, sf_dir, "orders").join(customer, _on("o_custkey", "c_custkey"), how), made)


def _on(a: str, b: str):
    return F.col(a) == F.col(b)


def sale_tree(spark: SparkSession, sf_dir: str, depth: int = 5, dummy_pct: int = 0) -> DataFrame:
    """One document per line item; every branch holds one value, so documents differ in the names they contain."""
    return inlined(sale_rows(spark, sf_dir, depth > 7), "sale_id", flatten(sale_spec(depth), depth), key="sale_id", dummy_pct=dummy_pct)


def sale_documents(spark: SparkSession, sf_dir: str, depth: int = 5, dummy_pct: int = 0, tests: list | None = None) -> DataFrame:
    """doc_id, nodes: the sale trees as whole documents, which the event engine takes without a shuffle by document."""
    parts = ", ".join(document_sql(n, "sale_id", dummy_pct, tests) for n in flatten(sale_spec(depth), depth))
    return sale_rows(spark, sf_dir, depth > 7).selectExpr("CAST(sale_id AS BIGINT) AS doc_id", f"array({parts}) AS nodes")


def sale_twigs(spark: SparkSession, sf_dir: str, depth: int = 5, tests: list | None = None, names: frozenset[str] | None = None) -> DataFrame:
    """doc_id, w0, w1, ...: the sale trees as twigs (``match.ways``); ``names`` are those that queries ask for, None keeps all."""
    made = _named(twigs_of(flatten(sale_spec(depth), depth), tests or [], names))
    return sale_rows(spark, sf_dir, depth > 7, made=made).selectExpr("CAST(sale_id AS BIGINT) AS doc_id", *made)


def _named(each: list[str]) -> dict[str, str]:
    return {f"w{k}": t for k, t in enumerate(each)}


def order_specs(depth: int) -> tuple[N, N]:
    """(head of an order, one line of it)."""
    whole = sale_spec(depth)
    placed, buyer, line = whole.children
    head = N(lit("order"), attrs={"key": "CAST(o_orderkey AS STRING)", "status": "o_orderstatus", "total": "CAST(CAST(o_totalprice AS DECIMAL(18,2)) AS STRING)"}, children=[
        N(lit("placed"), children=[placed.children[0]]), placed.children[1],
        N(lit("buyer"), attrs={"key": "CAST(c_custkey AS STRING)"}, children=[N("replace(c_mktsegment, ' ', '_')"), buyer.children[1], buyer.children[0].children[0]])])
    line.attrs = {"n": "CAST(n AS STRING)", **line.attrs}
    line.children[1:2] = [line.children[1], N(lit("discount"), "CAST(CAST(l_discount AS DECIMAL(18,2)) AS STRING)")]
    return head, line


def order_tree(spark: SparkSession, sf_dir: str, depth: int = 7, dummy_pct: int = 0) -> DataFrame:
    """One document per order with one ``line`` child per line item."""
    head, line = order_specs(depth)
    head_nodes = flatten(head, depth)
    line_nodes = flatten(line, depth, 0, 2, 0, "concat('', '/', 'order')") if depth >= 2 else []
    h, k = len(head_nodes), len(line_nodes)
    for n in line_nodes:
        n["parent"] = 0 if n["level"] == 2 else n["parent"]
    counted = read(spark, sf_dir, "lineitem").groupBy("l_orderkey").count().selectExpr("l_orderkey", "CAST(count AS INT) AS lines")
    orders = orders_of_customers(spark, sf_dir, "left").join(counted, _on("o_orderkey", "l_orderkey"), "left")
    tops = inlined(orders, "o_orderkey", head_nodes[1:], key="o_orderkey", dummy_pct=dummy_pct) if h > 1 else None
    root = {**head_nodes[0], "fin": f"CAST({h} + coalesce(lines, 0) * {k} AS INT)"}
    roots = inlined(orders, "o_orderkey", [root], key="o_orderkey", dummy_pct=dummy_pct)
    out = roots if tops is None else roots.unionByName(tops)
    if k:
        rows = sale_rows(spark, sf_dir, depth > 7)
        base = f"{h} + (n - 1) * {k}"
        shifted = inlined(rows, "l_orderkey", [n for n in line_nodes], base, "l_orderkey", dummy_pct)
        out = out.unionByName(shifted.selectExpr("doc_id", "pre", "fin", "level", "IF(level = 2, 0, parent) AS parent", "tag", "attrs", "text", "label_path"))
    return out


def order_pieces(spark: SparkSession, sf_dir: str, depth: int = 7, tests: list | None = None, ranked: bool = True) -> DataFrame:
    """doc_id, nodes: the order trees in pieces, the head of an order and each of its lines below the order's element.

    Positions count within a piece. ``ranked`` lines know their ``n``; where nothing asks for it they need not be sorted.
    ``tests`` as in ``document_sql``.
    """
    head, line = order_specs(depth)
    heads, lines = flatten(head, depth), flatten(N(head.tag, head.text, head.attrs, [line]), depth)
    array = lambda nodes: "array({}) AS nodes".format(", ".join(document_sql(n, "o_orderkey", 0, tests) for n in nodes))
    out = orders_of_customers(spark, sf_dir, "left").selectExpr("CAST(o_orderkey AS BIGINT) AS doc_id", array(heads))
    rows = sale_rows(spark, sf_dir, depth > 7, ranked)
    if not ranked:
        rows = rows.withColumn("n", F.lit(None).cast("int"))
    return out.unionByName(rows.selectExpr("CAST(o_orderkey AS BIGINT) AS doc_id", array(lines)))


def order_twigs(spark: SparkSession, sf_dir: str, depth: int = 7, tests: list | None = None, names: frozenset[str] | None = None, ranked: bool = True) -> DataFrame:
    """doc_id, w0, w1, ...: the pieces of ``order_pieces`` as twigs (``match.ways``)."""
    head, line = order_specs(depth)
    heads = _named(twigs_of(flatten(head, depth), tests or [], names))
    lines = _named(twigs_of(flatten(N(head.tag, head.text, head.attrs, [line]), depth), tests or [], names))
    tops = orders_of_customers(spark, sf_dir, "left", heads).selectExpr("CAST(o_orderkey AS BIGINT) AS doc_id", *heads)
    rows = sale_rows(spark, sf_dir, depth > 7, ranked, lines)
    if not ranked:
        rows = early(rows.withColumn("n", F.lit(None).cast("int")), lines)
    return tops.unionByName(rows.selectExpr("CAST(o_orderkey AS BIGINT) AS doc_id", *lines), allowMissingColumns=True)


def dim_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One large document per region: its nations, and their suppliers and customers as repeated siblings."""
    return spark.sql(
        """
        WITH places AS (SELECT r_regionkey, r_name, n_nationkey, n_name FROM {region} JOIN {nation} ON n_regionkey = r_regionkey),
        leaves AS (
          SELECT r_regionkey, n_nationkey, 'supplier' AS tag, s_name AS name, s_suppkey AS k FROM places JOIN {supplier} ON s_nationkey = n_nationkey
          UNION ALL SELECT r_regionkey, n_nationkey, 'customer', c_name, c_custkey FROM places JOIN {customer} ON c_nationkey = n_nationkey),
        every AS (
          SELECT r_regionkey AS doc_id, -1L AS nat, '' AS tag2, -1L AS k, 1 AS level, 'region' AS tag, r_name AS text, '/region' AS label_path FROM {region}
          UNION ALL SELECT r_regionkey, n_nationkey, '', -1L, 2, 'nation', n_name, '/region/nation' FROM places
          UNION ALL SELECT r_regionkey, n_nationkey, tag, k, 3, tag, name, concat('/region/nation/', tag) FROM leaves),
        numbered AS (
          SELECT *, CAST(row_number() OVER (PARTITION BY doc_id ORDER BY nat, tag2, k) - 1 AS INT) AS pre, CAST(count(*) OVER (PARTITION BY doc_id) AS INT) AS size FROM every),
        spans AS (
          SELECT *, CASE level WHEN 3 THEN pre + 1 WHEN 1 THEN size ELSE max(pre) OVER (PARTITION BY doc_id, nat) + 1 END AS fin,
                 CASE level WHEN 1 THEN -1 WHEN 2 THEN 0 ELSE min(pre) OVER (PARTITION BY doc_id, nat) END AS parent FROM numbered)
        SELECT CAST(doc_id AS BIGINT) AS doc_id, pre, fin, level, parent, tag, CAST(NULL AS MAP<STRING,STRING>) AS attrs, text, label_path FROM spans
        """,
        region=read(spark, sf_dir, "region"), nation=read(spark, sf_dir, "nation"), supplier=read(spark, sf_dir, "supplier"), customer=read(spark, sf_dir, "customer"))


def thread_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One document per conversation: each turn lies inside the turn before, its lines of text are ``line`` children."""
    return spark.sql(
        """
        WITH turns AS (
          SELECT conv_id, role, text, split(coalesce(text, ''), '\\n') AS lines, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS d FROM {conversations}),
        placed AS (
          SELECT *, sum(size(lines) + 1) OVER w AS upto, sum(size(lines) + 1) OVER (PARTITION BY conv_id) AS size,
                 concat('/', array_join(collect_list(role) OVER w, '/')) AS path FROM turns WINDOW w AS (PARTITION BY conv_id ORDER BY d ROWS UNBOUNDED PRECEDING)),
        based AS (SELECT *, upto - size(lines) - 1 AS base, lag(upto - size(lines) - 1) OVER (PARTITION BY conv_id ORDER BY d) AS above FROM placed)
        SELECT CAST(conv_id AS BIGINT) AS doc_id, CAST(base AS INT) AS pre, CAST(size AS INT) AS fin, CAST(d AS INT) AS level, CAST(coalesce(above, -1) AS INT) AS parent, role AS tag,
               CAST(NULL AS MAP<STRING,STRING>) AS attrs, CAST(NULL AS STRING) AS text, path AS label_path FROM based
        UNION ALL
        SELECT CAST(conv_id AS BIGINT), CAST(base + 1 + i AS INT), CAST(base + 2 + i AS INT), CAST(d + 1 AS INT), CAST(base AS INT), 'line',
               CAST(NULL AS MAP<STRING,STRING>), trim(l), concat(path, '/line') FROM based LATERAL VIEW posexplode(lines) x AS i, l
        """,
        conversations=read(spark, sf_dir, "conversations"))


def event_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One document per event: its type, value and the keys of its properties."""
    return spark.sql(
        """
        WITH e AS (SELECT *, from_json(props, 'map<string,string>') AS p FROM {events}),
        k AS (SELECT *, map_entries(p) AS entries FROM e)
        SELECT CAST(event_id AS BIGINT) AS doc_id, inline(concat(
          array(named_struct('pre', 0, 'fin', 4 + coalesce(size(entries), 0), 'level', 1, 'parent', -1, 'tag', 'event', 'attrs',
                  map('id', CAST(event_id AS STRING), 'user', CAST(user_id AS STRING)), 'text', CAST(NULL AS STRING), 'label_path', '/event'),
                named_struct('pre', 1, 'fin', 3, 'level', 2, 'parent', 0, 'tag', event_type, 'attrs', CAST(NULL AS MAP<STRING,STRING>), 'text', CAST(NULL AS STRING), 'label_path', concat('/event/', event_type)),
                named_struct('pre', 2, 'fin', 3, 'level', 3, 'parent', 1, 'tag', 'value', 'attrs', CAST(NULL AS MAP<STRING,STRING>), 'text', CAST(value AS STRING), 'label_path', concat('/event/', event_type, '/value')),
                named_struct('pre', 3, 'fin', 4 + coalesce(size(entries), 0), 'level', 2, 'parent', 0, 'tag', 'props', 'attrs', CAST(NULL AS MAP<STRING,STRING>), 'text', CAST(NULL AS STRING), 'label_path', '/event/props')),
          transform(coalesce(entries, array()), (x, i) -> named_struct('pre', 4 + i, 'fin', 5 + i, 'level', 3, 'parent', 3, 'tag', x.key, 'attrs', CAST(NULL AS MAP<STRING,STRING>), 'text', x.value, 'label_path', concat('/event/props/', x.key)))))
        FROM k
        """,
        events=read(spark, sf_dir, "events"))


def session_tree(spark: SparkSession, sf_dir: str, gap: str = "30 minutes") -> DataFrame:
    """One document per session of a user: an element per event, in order of time, its value as text."""
    return session_nodes(read(spark, sf_dir, "events"), gap)


def session_nodes(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.sparkSession.sql(
        f"""
        WITH s AS (
          SELECT user_id, session_window.start AS began, array_sort(collect_list(named_struct('ts', ts, 'id', event_id, 'type', event_type, 'value', value))) AS es
          FROM {{events}} GROUP BY user_id, session_window(ts, '{gap}'))
        SELECT CAST(es[0].id AS BIGINT) AS doc_id, inline(concat(
          array(named_struct('pre', 0, 'fin', 1 + size(es), 'level', 1, 'parent', -1, 'tag', 'session', 'attrs', map('user', CAST(user_id AS STRING)), 'text', CAST(NULL AS STRING), 'label_path', '/session')),
          transform(es, (e, i) -> named_struct('pre', 1 + i, 'fin', 2 + i, 'level', 2, 'parent', 0, 'tag', e.type, 'attrs', map('id', CAST(e.id AS STRING)), 'text', CAST(e.value AS STRING), 'label_path', concat('/session/', e.type)))))
        FROM s
        """,
        events=events)


def text_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One document per text with its labels as attributes and a ``para`` child per line."""
    return spark.sql(
        """
        WITH l AS (SELECT doc_id, max(quality) AS quality, max(toxic) AS toxic FROM {labels} GROUP BY doc_id),
        d AS (SELECT d.doc_id, lang, source, quality, toxic, split(coalesce(text, ''), '\\n') AS lines FROM {documents} d LEFT JOIN l ON d.doc_id = l.doc_id)
        SELECT CAST(doc_id AS BIGINT) AS doc_id, inline(concat(
          array(named_struct('pre', 0, 'fin', 1 + size(lines), 'level', 1, 'parent', -1, 'tag', 'doc', 'attrs', map_filter(map(
                  'lang', lang, 'source', source, 'quality', CAST(quality AS STRING), 'toxic', CAST(toxic AS STRING)), (k, v) -> v IS NOT NULL), 'text', CAST(NULL AS STRING), 'label_path', '/doc')),
          transform(lines, (x, i) -> named_struct('pre', 1 + i, 'fin', 2 + i, 'level', 2, 'parent', 0, 'tag', 'para', 'attrs', CAST(NULL AS MAP<STRING,STRING>), 'text', trim(x), 'label_path', '/doc/para'))))
        FROM d
        """,
        labels=read(spark, sf_dir, "labels"), documents=read(spark, sf_dir, "documents"))


def guide(nodes: DataFrame) -> DataFrame:
    """parent_tag, child_tag, level, documents, required: which names occur below which, and in how many documents."""
    pairs = nodes.selectExpr("doc_id", "level", "tag AS child_tag", "CASE WHEN level = 1 THEN '' ELSE element_at(split(label_path, '/'), -2) END AS parent_tag")
    total = nodes.where("level = 1").select("doc_id").distinct().count()  # every document has a root
    per = pairs.distinct().groupBy("parent_tag", "child_tag", "level").agg(F.count(F.lit(1)).alias("documents"))
    return per.withColumn("required", F.col("documents") == total)
