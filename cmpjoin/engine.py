"""Evaluation of queries: whole answers, first answers, existence, counts and aggregates.

Mode auto lists the plain join and filters it where that is small, and takes the comparisons apart otherwise; reduced always does the latter and chooses for each removal how it is taken back;
plain, block and array do so in one stated way.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .hypergraph import JoinTree, incident, supporting_trees
from .model import CompQuery, drop_self, filtered, homes, split_unequal
from .operators.ranges import dominance_agg
from .plans.bags import best_grouping, grouped
from .plans.baselines import pushed_down
from .plans.estimate import plain_pays
from .plans.planner import Live, planned
from .plans.reduction import Reduced, keyed, reduce_query, sided, unwind


def prepare(q: CompQuery, staged: bool = False) -> list[Reduced]:
    """Reduced queries, one for each branch of <>; relations are grouped first where no join tree supports the comparisons."""
    out = []
    if len(q.relations) > 1 and any(planned(b)[1] is None for b in split_unequal(q)):
        q = grouped(q, best_grouping(q))
    for branch in split_unequal(q):
        b, plan = planned(branch)
        if plan is None:
            b, plan = planned(grouped(drop_self(b), best_grouping(b)))
        out.append(reduce_query(b, plan, staged))
    return out


def _union(parts: list[DataFrame], q: CompQuery) -> DataFrame:
    out = reduce(DataFrame.unionByName, parts)
    return out if q.full or len(parts) == 1 else out.distinct()


def evaluate(q: CompQuery, mode: str = "auto", staged: bool = True) -> DataFrame:
    """All answers. Full heads keep the multiplicity of input rows; projected heads are sets. staged: reduced relations are written once."""
    if mode == "auto" and plain_pays(q.validate()):
        return pushed_down(q)
    return _union([unwind(r, "auto" if mode == "reduced" else mode) for r in prepare(q, staged)], q)


def evaluate_disjoint(parts: list[CompQuery], mode: str = "auto", staged: bool = True) -> DataFrame:
    """Union of queries with disjoint answers, such as heavy and light parts."""
    return _union([evaluate(p, mode, staged).select(*parts[0].output) for p in parts], parts[0])


def first(q: CompQuery, m: int, mode: str = "auto") -> DataFrame:
    """Any m answers, from m rows of each reduced root."""
    return _union([unwind(r, mode, m) for r in prepare(q)], q).limit(m)


def exists(q: CompQuery) -> bool:
    """Whether there is an answer; nothing is taken back."""
    return any(not r.root.isEmpty() for r in prepare(q))


def aggregate(q: CompQuery, keys: list[str], aggs: list[Column], mode: str = "auto", staged: bool = True) -> DataFrame:
    return evaluate(q, mode, staged).groupBy(*keys).agg(*aggs)


def count(q: CompQuery, mode: str = "auto") -> int:
    return evaluate(q, mode).count()


def _all_short(q: CompQuery, keys: list[str]) -> tuple[JoinTree, str, tuple[Live, ...]] | None:
    """A join tree on which every comparison is between neighbours, and a relation that holds all keys."""
    for t in supporting_trees(q):
        live = tuple(Live(c.left, c.right, c.strict, *incident(q, t, j)) for j, c in enumerate(q.comparisons))
        home = next((r.name for r in q.relations if set(keys) <= set(r.vars)), None)
        if home and all(c.b in t.neighbours(c.a) for c in live):
            return t, home, live
    return None


def count_by(q: CompQuery, keys: list[str], name: str = "n", mode: str = "auto", value: str | None = None, kind: str = "sum") -> DataFrame:
    """Answers of a full query per key, or the sum, min or max of value, an expression over one relation, over them. Keys whose values are all null are left out of a min or max. Where all comparisons are short and one relation has the keys, the other relations are summed into it one
    after another and no answer is ever listed; otherwise answers are listed and counted."""
    if kind not in ("sum", "min", "max") or (value is None and kind != "sum"):
        raise ValueError(f"unknown aggregate {kind} of {value}")
    parts, over = [], getattr(F, kind)
    for branch in split_unequal(q):
        b = drop_self(branch.validate())
        found = _all_short(b, keys) if b.full else None
        if found is None:
            listed = evaluate(branch, mode).groupBy(*keys).agg((F.count(F.lit(1)) if value is None else over(F.expr(value))).alias(name))
            parts.append(listed if kind == "sum" else listed.where(F.col(name).isNotNull()))
            continue
        t, home, live = found
        # a row weighs the sum, or the extremum, over the answers that it stands for; value comes in with the relation that has it
        home_of_value = homes(b, value)[0] if value is not None else None
        now = {r.name: filtered(b, r.name).withColumn("__w", F.expr(value) if r.name == home_of_value else F.lit(1).cast("bigint")) for r in b.relations}
        while len(t.nodes) > 1:
            leaf = next(x for x in t.leaves() if x != home)
            parent = t.neighbours(leaf)[0]
            z = [v for v in b.relation(leaf).vars if v in b.relation(parent).vars]
            mine = [c for c in live if leaf in (c.a, c.b)]
            points, z = keyed(now[leaf], z)
            probes, _ = keyed(now[parent], z if z != ["__one"] else [])
            points, probes, conditions = sided(points, probes, leaf, mine)
            points = points.select(*z, *(c.point for c in conditions), F.col("__w").alias("__t"))
            summed = dominance_agg(points, probes, z, conditions, kind, "__t", "__f")
            if kind == "sum":
                w = F.col("__w") * F.col("__f")
            else:
                w = F.col("__f" if leaf == home_of_value else "__w")
                home_of_value = parent if leaf == home_of_value else home_of_value
            now[parent] = summed.select(*b.relation(parent).vars, w.alias("__w"))
            t, live = t.without(leaf), tuple(c for c in live if c not in mine)
        found = now[home].groupBy(*keys).agg(over("__w").alias(name))
        parts.append(found if kind == "sum" else found.where(F.col(name).isNotNull()))
    if len(parts) == 1:
        return parts[0]
    return reduce(DataFrame.unionByName, parts).groupBy(*keys).agg(over(name).alias(name))
