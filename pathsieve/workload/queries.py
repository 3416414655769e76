"""Path queries drawn from the names that documents allow below one another.

A query starts at a name drawn from the non-leaf names (or, ``start='level'``, at a level drawn first) and walks down
allowed children to a leaf or to ``depth`` steps. The r-th most frequent of the allowed names weighs 1 / r^theta (ties
by name). Each step is a wildcard with probability ``wild`` and follows a descendant operator with probability
``descendant``; ``filter_level`` puts a test for the ``dummy`` attribute on that step. Draws depend on seed and query id only.
"""

from __future__ import annotations

import random
from collections import defaultdict

from pyspark.sql import DataFrame


def guide_rows(guide: DataFrame) -> list[tuple[str, str, int, int]]:
    """(parent, child, level, documents), ordered: as many rows as there are name pairs, however many documents."""
    return sorted((r["parent_tag"], r["child_tag"], r["level"], r["documents"]) for r in guide.collect())


def _weights(n: int, theta: float) -> list[float]:
    return [1.0 / (r + 1) ** theta for r in range(n)]


def queries(
    guide: list[tuple[str, str, int, int]], count: int, depth: int, wild: float = 0.0, filter_level: int = 0, theta: float = 0.0, seed: int = 42,
    descendant: float = 0.0, start: str = "name", rank: str = "frequency",
) -> list[tuple[int, str]]:
    """Pairs (query_id, path) with ids 1..count."""
    below: dict[str, dict[str, int]] = defaultdict(dict)
    levels: dict[int, dict[str, int]] = defaultdict(dict)
    total: dict[str, int] = defaultdict(int)
    for parent, child, level, documents in guide:
        below[parent][child] = below[parent].get(child, 0) + documents
        levels[level][child] = max(levels[level].get(child, 0), documents)
        total[child] = max(total[child], documents)
    order = lambda names: sorted(names, key=(lambda t: (-total[t], t)) if rank == "frequency" else (lambda t: t))
    children = {t: order(kids) for t, kids in below.items()}
    roots = set(children.get("", []))
    starts = order(t for t in total if t in below) if depth > 1 else order(total)
    by_level = {level: order(t for t in names if t in below or depth == 1) for level, names in levels.items() if level <= depth}
    by_level = {level: names for level, names in by_level.items() if names}
    out = []
    for query_id in range(1, count + 1):
        rnd = random.Random(f"{seed}/{query_id}")
        pool = by_level[rnd.choice(sorted(by_level))] if start == "level" else starts
        name = rnd.choices(pool, _weights(len(pool), theta))[0]
        names = [name]
        while len(names) < depth and (kids := children.get(names[-1])):
            names.append(rnd.choices(kids, _weights(len(kids), theta))[0])
        parts = []
        for i, n in enumerate(names):
            shown = "*" if rnd.random() < wild else n
            if filter_level == i + 1:
                shown += "[@dummy]"
            parts.append(("//" if i and rnd.random() < descendant else "/" if i else "") + shown)
        out.append((query_id, ("/" if name in roots else "//") + "".join(parts)))
    return out
