"""SQL views of the trees for the oracles, and what the sale tree allows."""

from __future__ import annotations

from pathsieve.operators import trees

PLACES = "places AS (SELECT n_nationkey, n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey)"
ROWS = f"""
{PLACES},
lines AS (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY {trees.LINE_ORDER}) AS n FROM lineitem),
sale AS (
  SELECT l_orderkey * 1000 + n AS sale_id, lines.*, orders.*, customer.*, part.*, c.n_name AS c_nation, c.r_name AS c_region, s.n_name AS s_nation, s.r_name AS s_region,
         r.p_name AS r_p_name, r.p_brand AS r_p_brand, r.p_type AS r_p_type
  FROM lines JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN places c ON c_nationkey = c.n_nationkey
  JOIN supplier ON l_suppkey = s_suppkey JOIN places s ON s_nationkey = s.n_nationkey JOIN part ON l_partkey = p_partkey
  LEFT JOIN part r ON r.p_partkey = (7 * part.p_partkey + 1) % (SELECT greatest(1, count(*)) FROM part))"""
ORDER_ROWS = f"""{ROWS},
ord AS (
  SELECT o_orderkey, o_orderstatus, o_orderdate, o_orderpriority, o_totalprice, o_custkey, c_acctbal, c_mktsegment, c.n_name AS c_nation, c.r_name AS c_region,
         l_orderkey IS NOT NULL AS has_line, l_returnflag, l_linestatus, l_quantity, l_extendedprice, l_shipdate, s_nation, s_region, p_type, p_brand, p_name
  FROM orders JOIN customer ON o_custkey = c_custkey JOIN places c ON c_nationkey = c.n_nationkey
  LEFT JOIN (SELECT l_orderkey, l_returnflag, l_linestatus, l_quantity, l_extendedprice, l_shipdate, s_nation, s_region, p_type, p_brand, p_name FROM sale) l ON l_orderkey = o_orderkey)"""


def duck(expression: str) -> str:
    """A tree spec's expression in the oracle's dialect: string lists count from 1 there."""
    for k in (1, 0):
        expression = expression.replace(f"p_name, ' ')[{k}]", f"p_name, ' ')[{k + 1}]")
    return expression


def sale_rows_sql(nodes: list[dict]) -> str:
    """np(doc_id, label_path, pre) of the sale trees; a node without a name (a related part that is missing) has a null path."""
    each = ", ".join(duck(n["path"]) for n in nodes)
    return f"WITH {ROWS}, np AS (SELECT sale_id AS doc_id, unnest([{each}]) AS label_path, unnest(range({len(nodes)}))::INT AS pre FROM sale)"


def sale_paths(depth: int) -> str:
    return sale_rows_sql(trees.flatten(trees.sale_spec(depth), depth))


def order_paths(depth: int = 7) -> str:
    """np(doc_id, label_path) of the order trees."""
    head, line = trees.order_specs(depth)
    tops = ", ".join(duck(n["path"]) for n in trees.flatten(head, depth))
    lines = trees.flatten(line, depth, 0, 2, 0, "concat('', '/', 'order')") if depth > 1 else []
    below = f"UNION ALL SELECT l_orderkey, unnest([{', '.join(duck(n['path']) for n in lines)}]) FROM sale" if lines else ""
    return f"""WITH {ORDER_ROWS}, heads AS (SELECT DISTINCT o_orderkey, o_orderdate, o_orderpriority, c_mktsegment, c_nation, c_region FROM ord),
  np AS (SELECT o_orderkey AS doc_id, unnest([{tops}]) AS label_path FROM heads {below})"""


def schema_guide(depth: int = 5) -> list[tuple[str, str, int, int]]:
    """What a sale tree of some depth allows, from the value domains of the tables; counts are in proportion to a value's share."""
    regions, types = ["ASIA", "AFRICA", "AMERICA", "EUROPE", "MIDDLE_EAST"], ["STANDARD", "PROMO", "SMALL", "ECONOMY", "LARGE", "MEDIUM"]
    segments, firsts = ["HOUSEHOLD", "MACHINERY", "BUILDING", "AUTOMOBILE", "FURNITURE"], ["blue", "new", "cold", "red", "large", "small", "hot", "old"]
    seconds, brands = ["anvil", "ring", "bolt", "plate", "rod", "widget", "gear", "gizmo"], [f"Brand_{k}" for k in range(1, 26)]
    nations, years, months = [f"NATION_{k}" for k in range(25)], [f"Y{k}" for k in range(1995, 2002)], [f"M{k}" for k in range(1, 13)]
    all_ = 60000
    rows = [("", "sale", 1, all_)] + [("sale", c, 2, all_) for c in ("placed", "buyer", "line")]
    rows += [("placed", y, 3, all_ // 7) for y in years] + [("placed", "urgency", 3, all_)] + [("urgency", f"P{k}", 4, all_ // 5) for k in range(1, 6)]
    rows += [(y, m, 4, all_ // 84) for y in years for m in months] + [("buyer", s, 3, all_ // 5) for s in segments] + [("buyer", "balance", 3, all_)]
    rows += [(s, n, 4, all_ // 125) for s in segments for n in nations] + [(n, r, 5, all_ // 125) for n in nations for r in regions]
    rows += [("line", c, 3, all_) for c in ("qty", "price", "shipped", "vendor", "item")] + [("shipped", y, 4, all_ // 7) for y in years] + [(y, m, 5, all_ // 84) for y in years for m in months]
    rows += [("vendor", n, 4, all_ // 25) for n in nations] + [("item", t, 4, all_ // 6) for t in types] + [(t, b, 5, all_ // 150) for t in types for b in brands]
    rows += [(b, w, 6, all_ // 200) for b in brands for w in firsts] + [(a, b, 7, all_ // 64) for a in firsts for b in seconds]
    return rows + ([("item", "related", 4, all_), ("related", "item", 5, all_)] if depth > 7 else [])
