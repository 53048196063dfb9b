"""How large a join is before its comparisons are applied: decides whether removals pay."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..hypergraph import join_trees
from ..model import CompQuery, filtered
from .bags import _reaches

#: Rows that a plain join may look at for each input row before removals are cheaper: those sort, aggregate, write and list each relation.
PLAIN_ROWS = 150


def follows_keys(q: CompQuery) -> bool:
    """Whether some relation determines its partners in all others by declared keys, so that the join has no more rows than it."""
    names = [r.name for r in q.relations]
    return any(_reaches(q, n, tuple(names)) for n in names)


def join_rows(q: CompQuery) -> tuple[float, float] | None:
    """(rows of all inputs, rows of the join without comparisons), in one job that brings two numbers for each relation; None if the relations are cyclic.

    Each edge of a join tree multiplies the join by the partners that a row has on average; these come from exact key counts, or from declared keys.
    """
    tree = next(iter(join_trees(CompQuery(q.relations), 1)), None)
    if tree is None:
        return None
    now = {r.name: filtered(q, r.name) for r in q.relations}
    figures = [df.agg(F.lit(f"n:{n}").alias("what"), F.count(F.lit(1)).cast("double").alias("v")) for n, df in now.items()]
    order, seen, edges = [tree.nodes[0]], {tree.nodes[0]}, []
    for parent in order:
        for child in tree.neighbours(parent):
            if child not in seen:
                seen.add(child)
                order.append(child)
                edges.append((parent, child))
    for parent, child in edges:
        z = _shared(q, parent, child)
        if z and not _by_key(q, parent, z) and not _by_key(q, child, z):
            a = now[parent].groupBy(*z).agg(F.count(F.lit(1)).alias("__a"))
            b = now[child].groupBy(*z).agg(F.count(F.lit(1)).alias("__b"))
            pairs = F.sum(F.col("__a").cast("double") * F.col("__b"))
            figures.append(a.join(b, z).agg(F.lit(f"e:{child}").alias("what"), F.coalesce(pairs, F.lit(0.0)).alias("v")))
    got = {r.what: r.v for r in reduce(DataFrame.unionAll, figures).collect()}
    rows = {n: got[f"n:{n}"] for n in now}
    size = rows[tree.nodes[0]]
    for parent, child in edges:
        z = _shared(q, parent, child)
        if not z:
            pairs = rows[parent] * rows[child]
        elif _by_key(q, child, z):
            pairs = rows[parent]
        elif _by_key(q, parent, z):
            pairs = rows[child]
        else:
            pairs = got[f"e:{child}"]
        size *= pairs / max(1.0, rows[parent])
    return sum(rows.values()), size


def _shared(q: CompQuery, a: str, b: str) -> list[str]:
    return [v for v in q.relation(a).vars if v in q.relation(b).vars]


def _by_key(q: CompQuery, name: str, z: list[str]) -> bool:
    keys = q.relation(name).keys
    return bool(keys) and set(keys) <= set(z)


def plain_pays(q: CompQuery) -> bool:
    """Whether the join without comparisons is small enough to be listed and filtered."""
    if follows_keys(q):
        return True
    found = join_rows(q)
    return found is not None and found[1] <= PLAIN_ROWS * found[0]
