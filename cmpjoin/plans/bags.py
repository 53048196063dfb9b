"""Relations grouped into bags, for queries outside the class: which groupings are allowed, how wide they are, and their rows."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace
from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..hypergraph import gyo, join_trees, kind, supporting_trees
from ..model import CompQuery, Relation, drop_self, filtered, split_unequal

Grouping = tuple[tuple[str, ...], ...]


def _connected(q: CompQuery, names: tuple[str, ...]) -> bool:
    left, have = list(names[1:]), set(q.relation(names[0]).vars)
    while left:
        nxt = next((n for n in left if have & set(q.relation(n).vars)), None)
        if nxt is None:
            return False
        left.remove(nxt)
        have |= set(q.relation(nxt).vars)
    return True


def bag(q: CompQuery, names: tuple[str, ...]) -> CompQuery:
    """q with the named relations joined into one, named after them. Filters go below the join; comparisons inside the bag follow by drop_self."""
    if len(names) == 1:
        return q
    name, vars_ = "+".join(names), tuple(dict.fromkeys(v for n in names for v in q.relation(n).vars))
    df = None
    if all(q.relation(n).df is not None for n in names):
        left, df = list(names[1:]), filtered(q, names[0])
        while left:
            nxt = next((n for n in left if set(df.columns) & set(q.relation(n).vars)), left[0])
            left.remove(nxt)
            other = filtered(q, nxt)
            on = [v for v in other.columns if v in df.columns]
            if not on:
                raise ValueError(f"the relations of bag {name} share no variables")
            df = df.join(other, on)
        df = df.select(*vars_)
    keys = next((q.relation(n).keys for n in names if q.relation(n).keys and _reaches(q, n, names)), ())
    kept = tuple(r for r in q.relations if r.name not in names)
    return replace(q, relations=(*kept, Relation(name, df, vars_, keys)), filters={n: f for n, f in q.filters.items() if n not in names})


def grouped(q: CompQuery, grouping: Grouping) -> CompQuery:
    for names in grouping:
        q = bag(q, names)
    return q


def bag_attr(q: CompQuery, name: str, variable: str, expression: str) -> CompQuery:
    """A computed variable on a bag, so that a comparison may use attributes of several relations."""
    r = q.relation(name)
    new = replace(r, df=r.df.withColumn(variable, F.expr(expression)) if r.df is not None else None, vars=(*r.vars, variable))
    return replace(q, relations=tuple(new if x.name == name else x for x in q.relations))


def auxiliary(q: CompQuery, of: str, vars_: tuple[str, ...], name: str) -> CompQuery:
    """An extra projected relation of a bag, which may serve as its parent in the join tree."""
    r = q.relation(of)
    return q.rel(name, r.df.select(*vars_).distinct() if r.df is not None else None, list(vars_), keys=vars_)


def _partitions(names: list[str]) -> Iterator[list[list[str]]]:
    if not names:
        yield []
        return
    first, rest = names[0], names[1:]
    for p in _partitions(rest):
        yield [[first], *p]
        for i in range(len(p)):
            yield [*p[:i], [first, *p[i]], *p[i + 1 :]]


def decompositions(q: CompQuery, short_only: bool = False) -> list[Grouping]:
    """Groupings into connected bags that give an acyclic query. short_only: those where every comparison left is between neighbours of some tree."""
    out = []
    for p in _partitions([r.name for r in q.relations]):
        g = tuple(tuple(b) for b in p)
        if not all(_connected(q, b) for b in g):
            continue
        branches = [drop_self(b) for b in split_unequal(grouped(bare(q), g))]
        if not gyo(branches[0])[0]:
            continue
        if short_only:
            ok = all(any(all(kind(b, t, j) != "long" for j in range(len(b.comparisons))) for t in join_trees(b)) for b in branches)
        else:
            ok = all(supporting_trees(b) for b in branches)
        if ok:
            out.append(g)
    return out


def bare(q: CompQuery) -> CompQuery:
    """q without data."""
    return replace(q, relations=tuple(replace(r, df=None) for r in q.relations))


def _reaches(q: CompQuery, start: str, names: tuple[str, ...]) -> bool:
    """Whether each row of one relation determines its partners in all others, by declared keys."""
    have, todo = set(q.relation(start).vars), [n for n in names if n != start]
    while todo:
        nxt = next((n for n in todo if q.relation(n).keys and set(q.relation(n).keys) <= have), None)
        if nxt is None:
            return False
        todo.remove(nxt)
        have |= set(q.relation(nxt).vars)
    return True


def edge_cover(vertices: set[str], edges: list[set[str]]) -> float:
    """Fractional edge cover number: the best basic solution of a linear program as small as the query."""
    n = len(edges)
    a = np.vstack([np.array([[float(v in e) for e in edges] for v in sorted(vertices)]), np.eye(n)])
    b = np.array([1.0] * len(vertices) + [0.0] * n)
    best = float(n)
    for rows in combinations(range(len(b)), n):
        m = a[list(rows)]
        if abs(np.linalg.det(m)) > 1e-9:
            x = np.linalg.solve(m, b[list(rows)])
            if (a @ x >= b - 1e-9).all():
                best = min(best, float(x.sum()))
    return best


def bag_width(q: CompQuery, names: tuple[str, ...]) -> float:
    """Exponent of N in the size of a bag; a bag joined along keys counts 1. Variables of one relation only do not widen a bag."""
    if any(_reaches(q, n, names) for n in names):
        return 1.0
    edges = [set(q.relation(n).vars) for n in names]
    shared = {v for v in set().union(*edges) if sum(v in e for e in edges) > 1}
    ends = {f"__only_{i}" for i, e in enumerate(edges) if e - shared}
    return edge_cover(shared | ends, [(e & shared) | ({f"__only_{i}"} & ends) for i, e in enumerate(edges)])


def grouping_width(q: CompQuery, g: Grouping) -> float:
    return max(bag_width(q, b) for b in g)


def width(q: CompQuery, short_only: bool = False) -> float | None:
    return min((grouping_width(q, g) for g in decompositions(q, short_only)), default=None)


def best_grouping(q: CompQuery, short_only: bool = False) -> Grouping:
    """Narrowest grouping; among equals the one with most bags."""
    found = decompositions(q, short_only)
    if not found:
        raise ValueError("no grouping of the relations gives an acyclic query")
    return min(found, key=lambda g: (grouping_width(q, g), -len(g)))


def triangles(edges: DataFrame) -> DataFrame:
    """Transitive triangles x1->x2->x3, x1->x3 of edges (src, dst), listed from wedges at the end of lower degree, so that no hub opens all its pairs."""
    both = edges.select(F.col("src").alias("n")).unionAll(edges.select(F.col("dst").alias("n"))).groupBy("n").agg(F.count(F.lit(1)).alias("deg"))
    ranked = edges.where("src <> dst").distinct().join(both.select(F.col("n").alias("src"), F.col("deg").alias("ds")), "src").join(both.select(F.col("n").alias("dst"), F.col("deg").alias("dd")), "dst")
    low = F.expr("ds < dd or (ds = dd and src < dst)")
    o = ranked.select(F.when(low, F.col("src")).otherwise(F.col("dst")).alias("u"), F.when(low, F.col("dst")).otherwise(F.col("src")).alias("v"), low.alias("up"))
    # each unordered pair of neighbours once, with the directions present between them
    o = o.groupBy("u", "v").agg(F.bool_or("up").alias("fwd"), F.bool_or(~F.col("up")).alias("bwd"))
    a = o.select("u", F.col("v").alias("v"), F.col("fwd").alias("uv"), F.col("bwd").alias("vu"))
    b = o.select("u", F.col("v").alias("w"), F.col("fwd").alias("uw"), F.col("bwd").alias("wu"))
    c = o.select(F.col("u").alias("v"), F.col("v").alias("w"), F.col("fwd").alias("vw"), F.col("bwd").alias("wv"))
    shut = a.join(c, "v").join(b, ["u", "w"])
    ways = [(x, y, z) for x in "uvw" for y in "uvw" for z in "uvw" if len({x, y, z}) == 3]
    found = F.array(*(F.when(F.col(x + y) & F.col(y + z) & F.col(x + z), F.struct(F.col(x).alias("x1"), F.col(y).alias("x2"), F.col(z).alias("x3"))) for x, y, z in ways))
    return shut.select(F.explode(F.filter(found, lambda t: t.isNotNull())).alias("t")).select("t.*")


def heavy_light(q: CompQuery, relation: str, variable: str, heavy_grouping: Grouping, light_grouping: Grouping, threshold: int | None = None) -> tuple[CompQuery, CompQuery]:
    """Split one relation by the frequency of a variable: rows above the threshold and the others, each with a grouping of its own. The answers are disjoint.

    threshold: square root of the relation's rows where it is not given. Frequencies stay in Spark; the split is a join that Spark may broadcast by size.
    """
    r = q.relation(relation)
    df = filtered(q, relation)
    limit = threshold if threshold is not None else max(1, int(df.count() ** 0.5))
    heavy = df.groupBy(variable).agg(F.count(F.lit(1)).alias("__f")).where(F.col("__f") > limit).select(variable)

    def part(rows: DataFrame, g: Grouping) -> CompQuery:
        return grouped(replace(q, relations=tuple(replace(r, df=rows) if x.name == relation else x for x in q.relations)), g)

    return part(df.join(heavy, variable, "left_semi").select(*r.vars), heavy_grouping), part(df.join(heavy, variable, "left_anti").select(*r.vars), light_grouping)
