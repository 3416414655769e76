"""Query sets made of what the given tables hold: a standing query for every combination of values that occurs.

A form is (path, states, source): expressions that Spark and the oracle's dialect share. A state is (name, relative position,
level) as the step table has them, so the SQL reads no path. There are as many queries as combinations of values,
not rows, and they are numbered in order of their paths.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pathsieve.operators import trees

TABLES = ("lineitem", "orders", "customer", "part", "supplier", "nation", "region")
_NATION = "JOIN {nation} ON n_nationkey = {key} JOIN {region} ON r_regionkey = n_regionkey"
_TYPE, _BRAND, _REGION, _SEGMENT = "replace(p_type, ' ', '_')", "replace(p_brand, '#', '_')", "replace(r_name, ' ', '_')", "replace(c_mktsegment, ' ', '_')"
_YEAR, _MONTH = "concat('Y', year({0}))", "concat('M', month({0}))"
_SHIPPED = (_YEAR.format("l_shipdate"), _MONTH.format("l_shipdate"))

LINES = [
    (f"concat('/order/line/shipped/', {_SHIPPED[0]}, '/', {_SHIPPED[1]})", [("'order'", 0, 1), ("'line'", 1, 0), ("'shipped'", 1, 0), (_SHIPPED[0], 1, 0), (_SHIPPED[1], 1, 0)], "{lineitem}"),
    (f"concat('//item/', {_TYPE}, '//', {_BRAND})", [("'item'", -1, -1), (_TYPE, 1, 0), (_BRAND, -1, -1)], "{lineitem} JOIN {part} ON p_partkey = l_partkey"),
    (f"concat('/order/*/*/', n_name, '//', {_REGION})", [("'order'", 0, 1), ("n_name", 3, 0), (_REGION, -1, -1)], "{lineitem} JOIN {supplier} ON s_suppkey = l_suppkey " + _NATION.replace("{key}", "s_nationkey"))]
ORDERS = [
    (f"concat('/order/placed/*/', {_MONTH.format('o_orderdate')})", [("'order'", 0, 1), ("'placed'", 1, 0), (_MONTH.format("o_orderdate"), 2, 0)], "{orders}"),
    (f"concat('//', {_SEGMENT}, '//', n_name, '/*')", [(_SEGMENT, -1, -1), ("n_name", -1, -1), ("'*'", 1, 0)], "{orders} JOIN {customer} ON c_custkey = o_custkey " + _NATION.replace("{key}", "c_nationkey")),
    (f"concat('//buyer//', {_REGION})", [("'buyer'", -1, -1), (_REGION, -1, -1)], "{orders} JOIN {customer} ON c_custkey = o_custkey " + _NATION.replace("{key}", "c_nationkey"))]
#: One nested path: (branch, name, states it leads to as branch.step) in place of a state.
NESTED = [
    (f"concat('/order/line[item//', {_BRAND}, ']/vendor//', {_REGION})",
     [("0", "'order'", "0.2"), ("0", "'line'", "0.3 1.1"), ("0", "'vendor'", "0.4"), ("0", _REGION, ""), ("1", "'item'", "1.2"), ("1", _BRAND, "")],
     "{lineitem} JOIN {part} ON p_partkey = l_partkey JOIN {supplier} ON s_suppkey = l_suppkey " + _NATION.replace("{key}", "s_nationkey"))]


def paths(spark: SparkSession, sf_dir: str, forms: list) -> list[tuple[int, str]]:
    """(query_id, path), numbered from 1; queries are metadata and few."""
    given: dict[str, DataFrame] = {t: trees.read(spark, sf_dir, t) for t in TABLES}
    each = [spark.sql(f"SELECT DISTINCT {path} AS path FROM {source}", **{t: d for t, d in given.items() if "{" + t + "}" in source}) for path, _, source in forms]
    found = {r["path"] for df in each for r in df.collect()} - {None}
    return list(enumerate(sorted(found), 1))


def _queries_sql(forms: list) -> str:
    parts = []
    for path, states, source in forms:
        held = ", ".join("{{'a': {}, 'b': {}, 'c': {}}}".format(*(f"'{v}'" if isinstance(v, str) and k != at else v for k, v in enumerate(s))) for s in states for at in [1 if isinstance(s[0], str) and s[0].isdigit() else 0])
        parts.append(f"SELECT DISTINCT {path} AS path, [{held}] AS states FROM {source.format(**{t: t for t in TABLES})}")
    return f"q AS (SELECT row_number() OVER (ORDER BY path) AS query_id, states FROM ({' UNION ALL '.join(parts)}) WHERE path IS NOT NULL)"


def steps_sql(forms: list) -> str:
    return f"""WITH {_queries_sql(forms)} SELECT query_id::BIGINT AS query_id, k::INT AS seq, states[k].a AS tag, k::INT AS position, states[k].b::INT AS relative_pos, states[k].c::INT AS level
      FROM (SELECT query_id, states, unnest(range(1, len(states) + 1)) AS k FROM q)"""


def next_sql(forms: list) -> str:
    return f"""WITH {_queries_sql(forms)}, s AS (SELECT query_id, states[k].a::INT AS branch, k, states[k].b AS tag, states[k].c AS leads_to FROM (SELECT query_id, states, unnest(range(1, len(states) + 1)) AS k FROM q))
      SELECT query_id::BIGINT AS query_id, branch, row_number() OVER (PARTITION BY query_id, branch ORDER BY k)::INT AS seq, tag, leads_to FROM s"""


def starts_head(forms: list, balanced: bool) -> str:
    """p(query_id, tags, start): where a query starts; when balanced, at the name with the shortest list so far, ties to the earlier, a wildcard last."""
    tags = f"{_queries_sql(forms)}, t AS (SELECT query_id, list_transform(states, lambda s: s.a) AS tags FROM q)"
    if not balanced:
        return f"WITH {tags}, p AS (SELECT query_id, tags, 1 AS start FROM t)"
    best = "list_sort(list_transform(range(1, len(tags) + 1), lambda k: {'star': tags[k] = '*', 'n': len(list_filter(used, lambda u: u = tags[k])), 'k': k}))[1].k"
    return f"""WITH RECURSIVE {tags}, w AS (SELECT 0::BIGINT AS i, 0::BIGINT AS start, []::VARCHAR[] AS used
      UNION ALL SELECT i + 1, best, list_append(used, tags[best]) FROM (SELECT i, used, tags, {best} AS best FROM w JOIN t ON t.query_id = w.i + 1)),
      p AS (SELECT query_id, tags, start FROM t JOIN w ON w.i = t.query_id)"""


def lists_sql(forms: list, balanced: bool) -> str:
    show = lambda test: f"coalesce(string_agg(query_id || '-' || k, ' ' ORDER BY query_id, k) FILTER (WHERE {test}), '')"
    return f"""{starts_head(forms, balanced)}, s AS (SELECT query_id, tags[k] AS tag, k, start FROM (SELECT *, unnest(range(1, len(tags) + 1)) AS k FROM p))
      SELECT tag, {show('k = start')} AS live, {show('k > start')} AS parked FROM s WHERE k >= start GROUP BY tag"""


def keys_sql(forms: list) -> str:
    return f"{starts_head(forms, True)} SELECT query_id::BIGINT AS query_id, tags[start] AS key, array_to_string(list_sort(list_distinct(tags)), ' ') AS required FROM p"


def lengths_sql(forms: list, balanced: bool) -> str:
    """(tag, n) of the live lists."""
    return f"SELECT tags[start] AS tag, count(*) AS n FROM ({starts_head(forms, balanced)} SELECT tags, start FROM p) GROUP BY 1"
