"""Path queries as rows of steps: what each automaton waits for, state by state.

A step keeps the least distance to the step before (``min_gap``, counting wildcards between) and whether the distance
is open (``gap_open``, a descendant operator is among them). ``position``, ``relative_pos`` and ``level`` are the
classic encoding: relative_pos is 0 for a first step without descendant operator, -1 behind one, else min_gap; level
is the document level for a first step at a fixed distance from the root, -1 behind a descendant operator, else 0.

``wildcards='exact'`` keeps least distances behind descendant operators and a step for a trailing wildcard;
``'literal'`` follows the classic encoding, which loses both. A query of wildcards only has no step: it holds
for documents at least ``least_depth`` deep. Filters of a step are put in disjunctive normal form; a nested path in
one becomes a branch, a query of its own that starts at the owner's node or, if absolute, at the document.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from pathsieve.paths.parse import Bool, Path, Test, parse

LEAF = "struct<kind:string,name:string,op:string,value:string,num:double,branch:int,neg:boolean>"
STEP_SCHEMA = (
    "query_id long, branch int, seq int, tag string, min_gap int, gap_open boolean, position int, relative_pos int, level int, "
    f"dnf array<array<{LEAF}>>, next array<struct<branch:int,seq:int>>, is_final boolean"
)
MOST_TERMS = 64


@dataclass
class Step:
    seq: int
    tag: str
    min_gap: int
    gap_open: bool
    position: int
    relative_pos: int
    level: int
    dnf: list = field(default_factory=list)  # [] : no filter
    is_final: bool = False
    next: list = field(default_factory=list)  # (branch, seq) of the states this one leads to

    @property
    def filtered(self) -> bool:
        return bool(self.dnf)

    @property
    def branches(self) -> list[int]:
        return sorted({leaf[5] for conj in self.dnf for leaf in conj if leaf[0] == "branch"})


@dataclass
class Automaton:
    """One query, or one branch of it: ``owner`` is (branch, seq) of the step whose filter holds it."""

    query_id: int
    branch: int
    absolute: bool
    steps: list[Step]
    least_depth: int = 0
    owner: tuple[int, int] | None = None
    depth: int = 0

    @property
    def required(self) -> list[str]:
        return sorted({s.tag for s in self.steps if s.tag != "*"})


def _negation_normal(e, neg: bool = False):
    if isinstance(e, Bool):
        if e.op == "not":
            return _negation_normal(e.parts[0], not neg)
        op = {"and": "or", "or": "and"}[e.op] if neg else e.op
        return (op, [_negation_normal(p, neg) for p in e.parts])
    return ("leaf", e, neg)


def _disjuncts(e) -> list[list]:
    if e[0] == "leaf":
        return [[e[1:]]]
    parts = [_disjuncts(p) for p in e[1]]
    if e[0] == "or":
        return [c for p in parts for c in p]
    out = [[]]
    for p in parts:
        out = [a + b for a in out for b in p]
        if len(out) > MOST_TERMS:
            raise ValueError("a filter has too many alternatives")
    return out


class _Builder:
    def __init__(self, query_id: int, wildcards: str):
        if wildcards not in ("exact", "literal"):
            raise ValueError(wildcards)
        self.query_id, self.exact, self.made = query_id, wildcards == "exact", []

    def add(self, path: Path, owner, depth: int) -> int:
        """The path's automaton and those of its branches. A state leads to the next one of its own path and, for each nested
        path that starts at its element, to that path's first state; an absolute one starts at the document instead."""
        branch = len(self.made)
        relative = owner is not None and not path.absolute
        made = Automaton(self.query_id, branch, path.absolute or owner is None, [], owner=owner, depth=depth)
        self.made.append(made)
        gap, is_open = 0, owner is None and not path.absolute
        for i, loc in enumerate(path.steps):
            gap, is_open = gap + 1, is_open or loc.descendant
            last = i + 1 == len(path.steps)
            if loc.name == "*" and not loc.filters and not (last and made.steps and self.exact) and not (last and (owner or relative) and self.exact):
                continue
            first = not made.steps
            step = Step(
                len(made.steps) + 1, loc.name, gap if self.exact or not is_open else 1, is_open, len(made.steps) + 1,
                -1 if is_open else 0 if first and not relative else gap, -1 if is_open else gap if first and not relative else 0,
            )
            made.steps.append(step)
            if loc.filters:
                whole = ("and", [_negation_normal(f) for f in loc.filters])
                step.dnf = [[self.leaf(x, neg, (branch, step.seq), depth) for x, neg in conj] for conj in _disjuncts(whole)]
            gap, is_open = 0, False
        if not made.steps:
            if not self.exact:
                raise ValueError("a path of wildcards only can't be kept in the literal encoding")
            made.least_depth = len(path.steps)
        else:
            made.steps[-1].is_final = True
        for s in made.steps:
            inner = [self.made[b] for b in s.branches]
            s.next = ([] if s.is_final else [(branch, s.seq + 1)]) + [(a.branch, 1) for a in inner if not a.absolute and a.steps]
        return branch

    def leaf(self, e, neg: bool, owner: tuple[int, int], depth: int) -> tuple:
        if isinstance(e, Path):
            return ("branch", "", "exists", "", None, self.add(e, owner, depth + 1), neg)
        assert isinstance(e, Test)
        return (e.kind, e.name, e.op, e.value, float(e.value) if e.numeric else None, -1, neg)


def compile_query(query_id: int, path: str, wildcards: str = "exact") -> list[Automaton]:
    """The query's automaton (first) and those of its branches."""
    builder = _Builder(query_id, wildcards)
    builder.add(parse(path), None, 0)
    return builder.made


def decompose(spark: SparkSession, automata: list[Automaton]) -> DataFrame:
    """The steps as a table (STEP_SCHEMA)."""
    rows = [
        (a.query_id, a.branch, s.seq, s.tag, s.min_gap, s.gap_open, s.position, s.relative_pos, s.level,
         [[tuple(leaf) for leaf in c] for c in s.dnf], s.next, s.is_final)
        for a in automata for s in a.steps
    ]
    return spark.createDataFrame(rows, STEP_SCHEMA)


def prefix_regex(steps: list[Step], upto: int, tag_class: str = r"[^/]+") -> str:
    """A pattern that a node's label path (``/a/b/c``) fits if steps 1..upto lie on it and step ``upto`` is the node itself."""
    out = "^"
    for s in steps[:upto]:
        gap = f"(?:/{tag_class})" + (f"{{{s.min_gap - 1},}}" if s.gap_open else f"{{{s.min_gap - 1}}}")
        out += ("" if s.min_gap == 1 and not s.gap_open else gap) + "/" + (tag_class if s.tag == "*" else re.escape(s.tag))
    return out + "$"


def path_regex(a: Automaton) -> str:
    """The pattern of the whole structure; a path of wildcards only fits any label path deep enough."""
    return prefix_regex(a.steps, len(a.steps)) if a.steps else f"^(?:/[^/]+){{{a.least_depth}}}"
