"""What the SQL oracles know of path queries. Nothing here uses the library's parser, automata or index.

A path is read as text: locations (separator, name, has the dummy filter). A state of its automaton is a named location,
or a wildcard at the end of a path that has a name before it. Patterns say which label paths a location can stand on.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

_LOCATION = re.compile(r"(//?)([^/\[]+)(\[[^\]]*\])?")
ANY = "[^/]+"


def locations(path: str) -> list[tuple[str, str, bool]]:
    return [(sep, name, bool(test)) for sep, name, test in _LOCATION.findall(path if path.startswith("/") else "//" + path)]


def pattern(locs: list[tuple[str, str, bool]]) -> str:
    """Label paths whose last element can be the last location."""
    return "^" + "".join((f"(/{ANY})*/" if sep == "//" else "/") + (ANY if name == "*" else re.escape(name)) for sep, name, _ in locs) + "$"


def names(path: str) -> list[str]:
    return sorted({name for _, name, _ in locations(path)} - {"*"})


def states(path: str) -> list[int]:
    """Indexes of the locations that are states."""
    locs = locations(path)
    named = [i for i, (_, name, test) in enumerate(locs) if name != "*" or test]
    return named + ([len(locs) - 1] if named and named[-1] != len(locs) - 1 else [])


def starts(queries: list[tuple[int, str]], balanced: bool) -> dict[int, int]:
    """query -> number (from 1) of the state it starts in; by the shortest list so far when balanced, ties to the earlier state."""
    lengths: dict[str, int] = {}
    out = {}
    for q, path in sorted(queries):
        locs, at = locations(path), states(path)
        if not at:
            continue
        best = 0
        if balanced:
            order = sorted(range(len(at)), key=lambda k: (locs[at[k]][1] == "*", lengths.get(locs[at[k]][1], 0), k))
            best = order[0]
        name = locs[at[best]][1]
        lengths[name] = lengths.get(name, 0) + 1
        out[q] = best + 1
    return out


def start_names(queries: list[tuple[int, str]], balanced: bool) -> list[tuple[int, str]]:
    at = starts(queries, balanced)
    return [(q, locations(p)[states(p)[at[q] - 1]][1]) for q, p in sorted(queries) if q in at]


@dataclass
class Sets:
    """One query set as rows of SQL."""

    queries: list[tuple[int, str]]

    def states_sql(self) -> str:
        """query_id, k, n, tag, awaits, rx, fk (state with the dummy filter or 0), p (state of the balanced start)."""
        pivots, rows = starts(self.queries, True), []
        for q, path in self.queries:
            locs, at = locations(path), states(path)
            fk = next((k + 1 for k, i in enumerate(at) if locs[i][2]), 0)
            for k, i in enumerate(at):
                awaits = locs[at[k + 1]][1] if k + 1 < len(at) else ""
                rows.append(f"({q}, {k + 1}, {len(at)}, '{locs[i][1]}', '{awaits}', '{pattern(locs[: i + 1])}', {fk}, {pivots[q]})")
        return f"st(query_id, k, n, tag, awaits, rx, fk, p) AS (VALUES {', '.join(rows)})"

    def required_sql(self) -> str:
        rows = ", ".join("({}, [{}]::VARCHAR[], {})".format(q, ", ".join(f"'{t}'" for t in names(p)), 0 if states(p) else len(locations(p))) for q, p in self.queries)
        return f"rq(query_id, req, shallow) AS (VALUES {rows})"


def counters_sql(head: str, queries: list[tuple[int, str]], marked: str = "false") -> str:
    """Sums of all counters over all documents, a row per variant.

    ``head`` defines np(doc_id, label_path, pre), label paths being unique within a document; ``marked`` is the test of an
    element (doc_id, pre) for the dummy attribute. Every look-up, promotion and prefix check is a row of ``w``: at which
    label path it happens, for which query, and which element's mark it depends on (none: it always happens).
    """
    sets = Sets(queries)
    return f"""{head},
  {sets.states_sql()}, {sets.required_sql()},
  paths AS (SELECT label_path, string_split(label_path, '/') AS s, string_split(label_path, '/')[-1] AS tag FROM (SELECT DISTINCT label_path FROM np)),
  hits AS (SELECT query_id, k, n, p, awaits, fk, label_path,
             CASE WHEN fk > 0 AND fk <= k THEN array_to_string(s[1:len(s) - (k - fk)], '/') END AS need
           FROM st JOIN paths ON (st.tag = paths.tag OR st.tag = '*') WHERE regexp_matches(label_path, rx)),
  below AS (SELECT h.query_id, h.k, h.p, h.need, v.label_path FROM hits h JOIN paths v ON (h.awaits = v.tag OR h.awaits = '*') AND starts_with(v.label_path, h.label_path || '/') WHERE h.k < h.n),
  w AS (
    SELECT label_path, query_id, NULL AS need, 1 AS cf, 0 AS pf, 0 AS cb, 0 AS pb, 0 AS pc, 0 AS ok FROM st JOIN paths ON st.tag = paths.tag OR st.tag = '*' WHERE k = 1
    UNION ALL SELECT label_path, query_id, NULL, 0, 0, 1, 0, 0, 0 FROM st JOIN paths ON st.tag = paths.tag OR st.tag = '*' WHERE k = p
    UNION ALL SELECT label_path, query_id, CASE WHEN fk = p THEN label_path END, 0, 0, 0, 0, 1, 0 FROM st JOIN paths ON st.tag = paths.tag OR st.tag = '*' WHERE k = p AND p > 1
    UNION ALL SELECT label_path, query_id, need, 0, 1, 0, (k >= p)::INT, 0, 0 FROM hits WHERE k < n
    UNION ALL SELECT label_path, query_id, need, 0, 0, 0, 0, 0, 1 FROM hits WHERE k = p AND p > 1
    UNION ALL SELECT label_path, query_id, need, 1, 0, (k >= p)::INT, 0, 0, 0 FROM below),
  w2 AS (SELECT label_path, query_id, need, sum(cf) AS cf, sum(pf) AS pf, sum(cb) AS cb, sum(pb) AS pb, sum(pc) AS pc, sum(ok) AS ok FROM w GROUP BY ALL),
  marks AS (SELECT doc_id, label_path AS need, true AS yes FROM np WHERE {marked}),
  met AS (SELECT np.doc_id, w2.* EXCLUDE (label_path, need) FROM np JOIN w2 USING (label_path) LEFT JOIN marks m ON m.doc_id = np.doc_id AND m.need = w2.need WHERE w2.need IS NULL OR m.yes),
  per AS (SELECT doc_id, query_id, sum(cf) AS cf, sum(pf) AS pf, sum(cb) AS cb, sum(pb) AS pb, sum(pc) AS pc, sum(ok) AS ok FROM met GROUP BY ALL),
  depth AS (SELECT doc_id, max(len(string_split(label_path, '/')) - 1) AS depth, list(DISTINCT string_split(label_path, '/')[-1]) AS tags FROM np GROUP BY 1),
  alive AS (SELECT doc_id, query_id, true AS alive FROM depth, rq WHERE list_has_all(tags, req)),
  won AS (SELECT DISTINCT np.doc_id, query_id FROM np JOIN hits USING (label_path) LEFT JOIN marks m ON m.doc_id = np.doc_id AND m.need = hits.need WHERE k = n AND (hits.need IS NULL OR m.yes)
          UNION ALL SELECT doc_id, query_id FROM depth, rq WHERE shallow > 0 AND depth >= shallow),
  reach AS (SELECT DISTINCT doc_id, query_id, 'f' AS form FROM np JOIN hits USING (label_path) WHERE k = 1
            UNION ALL SELECT DISTINCT doc_id, query_id, 'b' FROM np JOIN hits USING (label_path) WHERE k = 1 AND p = 1
            UNION ALL SELECT DISTINCT doc_id, query_id, 'b' FROM np JOIN paths USING (label_path) JOIN st ON st.tag = paths.tag OR st.tag = '*' WHERE k = p AND p > 1),
  e AS (SELECT sum((form = 'f')::INT) AS f, sum((form = 'b')::INT) AS b, sum((form = 'f' AND alive)::INT) AS fa, sum((form = 'b' AND alive)::INT) AS ba FROM reach LEFT JOIN alive USING (doc_id, query_id)),
  t AS (SELECT (SELECT count(*) FROM depth) AS docs, (SELECT count(*) FROM won) AS matched, (SELECT count(*) FROM alive) AS screened,
          sum((cf > 0)::INT) AS tf, sum((cb > 0)::INT) AS tb, sum((cf > 0 AND alive)::INT) AS tfa, sum((cb > 0 AND alive)::INT) AS tba,
          sum(cf) AS cf, sum(pf) AS pf, sum(cb) AS cb, sum(pb) AS pb, sum(pc) AS pc, sum(pc - ok) AS bad,
          sum(cf) FILTER (alive) AS cfa, sum(pf) FILTER (alive) AS pfa, sum(cb) FILTER (alive) AS cba, sum(pb) FILTER (alive) AS pba, sum(pc) FILTER (alive) AS pca, sum(pc - ok) FILTER (alive) AS bada
        FROM per LEFT JOIN alive USING (doc_id, query_id))
  SELECT variant, docs::BIGINT AS docs, matched::BIGINT AS matched, {', '.join(f'coalesce({c}, 0)::BIGINT AS {c}' for c in ('touched', 'entered', 'screened_in', 'step_checks', 'promotions', 'prefix_checks', 'prefix_failures'))} FROM (
    SELECT 'M1' AS variant, docs, matched, tf AS touched, e.f AS entered, 0 AS screened_in, cf AS step_checks, pf AS promotions, 0 AS prefix_checks, 0 AS prefix_failures FROM t, e
    UNION ALL SELECT 'M2', docs, matched, tb, e.b, 0, cb, pb, pc, bad FROM t, e
    UNION ALL SELECT 'M3', docs, matched, tfa, e.fa, screened, cfa, pfa, 0, 0 FROM t, e
    UNION ALL SELECT 'M4', docs, matched, tba, e.ba, screened, cba, pba, pca, bada FROM t, e)"""


def by_patterns(head: str, queries: list[tuple[int, str]], final: str = "SELECT DISTINCT doc_id, query_id FROM np JOIN hit USING (label_path)") -> str:
    """Structure-only queries as patterns over the distinct label paths; where a path ends in a name, only paths that end in it are tried."""
    rows = []
    for q, p in queries:
        locs = locations(p)
        rx = pattern(locs) if any(name != "*" for _, name, _ in locs) else f"^(/{ANY}){{{len(locs)},}}$"
        rows.append(f"({q}, '{locs[-1][1]}', '{rx}')")
    return f"""{head}, paths AS (SELECT DISTINCT label_path, string_split(label_path, '/')[-1] AS tag FROM np), q(query_id, tag, rx) AS (VALUES {', '.join(rows)}),
        hit AS (SELECT label_path, query_id::BIGINT AS query_id FROM paths JOIN q ON q.tag = paths.tag OR q.tag = '*' WHERE regexp_matches(label_path, rx)) {final}"""
