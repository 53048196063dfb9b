"""Execution of reduction plans: remove leaves, then take the removals back to list the answers."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import CompQuery, filtered
from ..operators.ranges import BLOCK, Condition, array_prefix_join, dominance_agg, dominance_join, residual_join
from ..storage import stage
from .planner import Live, Move, ReductionPlan

#: The plain join is used up to this many pairs for each input row.
PLAIN_PAIRS = 64


@dataclass(frozen=True)
class Step:
    move: Move
    leaf: DataFrame
    single: bool  # at most one leaf row per key, by a declared key


@dataclass(frozen=True)
class Reduced:
    query: CompQuery
    plan: ReductionPlan
    root: DataFrame
    steps: tuple[Step, ...]


def keyed(df: DataFrame, z: list[str]) -> tuple[DataFrame, list[str]]:
    """Relations without shared variables meet under one constant key."""
    return (df, z) if z else (df.withColumn("__one", F.lit(1)), ["__one"])


def sided(leaf: DataFrame, other: DataFrame, name: str, comparisons: Iterable[Live]) -> tuple[DataFrame, DataFrame, list[Condition]]:
    """Both inputs with the sides of the comparisons as columns, and the conditions on those."""
    conditions = []
    for i, c in enumerate(comparisons):
        mine, theirs, above = c.seen_from(name)
        leaf, other = leaf.withColumn(f"__s{i}", F.expr(mine)), other.withColumn(f"__b{i}", F.expr(theirs))
        conditions.append(Condition(f"__s{i}", f"__b{i}", above, c.strict))
    return leaf, other, conditions


def remove(leaf: DataFrame, parent: DataFrame, move: Move) -> DataFrame:
    """The parent after removal of the leaf: rows without a partner are gone, the helper summarises the partners."""
    columns = parent.columns
    leaf, z = keyed(leaf, list(move.z))
    parent, _ = keyed(parent, list(move.z))
    if move.target is None:
        return parent.join(leaf.select(*z).distinct(), z, "left_semi").select(*columns)
    points, probes, conditions = sided(leaf, parent, move.leaf, move.conditions)
    side, _, above = move.target.seen_from(move.leaf)
    points = points.select(*z, *(c.point for c in conditions), F.expr(side).alias("__t")).where("__t is not null")
    out = dominance_agg(points, probes, z, conditions, "max" if above else "min", "__t", move.helper, wide=not move.z)
    if move.filter:
        return out.where(move.filter).select(*columns)
    return out.select(*columns, move.helper)


def reduce_query(q: CompQuery, plan: ReductionPlan, staged: bool = False) -> Reduced:
    """Run all removals. staged: write each changed relation once, which cuts lineage where relations are large."""
    now = {r.name: filtered(q, r.name) for r in q.relations}
    steps = []
    for m in plan.moves:
        keys = q.relation(m.leaf).keys
        steps.append(Step(m, now[m.leaf], bool(keys) and set(keys) <= set(m.z)))
        reduced = remove(now[m.leaf], now[m.parent], m)
        now[m.parent] = stage(reduced, f"reduced-{m.parent}") if staged else reduced
    return Reduced(q, plan, now[plan.root], tuple(steps))


def estimated_pairs(parts: DataFrame, leaf: DataFrame, z: list[str]) -> tuple[int, int]:
    """Pairs that a plain join on z looks at, and rows of both inputs: one aggregation, one row to the driver."""
    a = parts.groupBy(*z).agg(F.count(F.lit(1)).alias("__a"))
    b = leaf.groupBy(*z).agg(F.count(F.lit(1)).alias("__b"))
    row = a.join(b, z).agg(F.sum(F.col("__a").cast("double") * F.col("__b")).alias("pairs"), F.sum(F.col("__a") + F.col("__b")).alias("rows")).first()
    return int(row["pairs"] or 0), int(row["rows"] or 0)


def take_back(parts: DataFrame, step: Step, mode: str = "auto", block: int = BLOCK) -> DataFrame:
    """Partial answers joined with the leaf rows that belong to them.

    mode: plain (join, then test), block (by ranks or dyadic nodes), array (sorted arrays, bounded groups, one comparison), or auto, which takes plain
    for key joins and for few pairs per row.
    """
    m = step.move
    parts, z = keyed(parts, list(m.z))
    leaf, _ = keyed(step.leaf, list(m.z))
    if not m.comparisons:
        return parts.join(leaf, z).drop("__one")
    leaf, parts, conditions = sided(leaf, parts, m.leaf, m.comparisons)
    if mode == "auto":
        if step.single:
            mode = "plain"
        else:
            pairs, rows = estimated_pairs(parts, leaf, z)
            mode = "plain" if pairs <= PLAIN_PAIRS * rows else "block"
    if mode == "plain":
        out = residual_join(parts, leaf, z, conditions)
    elif mode == "array" and len(conditions) == 1:
        out = array_prefix_join(parts, leaf, z, conditions[0])
    else:
        out = dominance_join(parts, leaf, z, conditions, block, wide=not m.z)
    return out.drop("__one", *(x for c in conditions for x in (c.point, c.bound)))


def unwind(reduced: Reduced, mode: str = "auto", limit: int | None = None) -> DataFrame:
    """Answers, with the head's columns. limit: that many root rows suffice, as each extends to at least one answer; full heads only."""
    q = reduced.query
    if limit is not None and not q.full:
        raise ValueError("a limit on partial answers needs a full head")
    parts = reduced.root if limit is None else reduced.root.limit(limit)
    steps = {s.move.leaf: s for s in reduced.steps}
    for m in reduced.plan.unwound(q):
        parts = take_back(parts, steps[m.leaf], mode)
        parts = parts if limit is None else parts.limit(limit)
    out = parts.select(*q.output)
    return out if q.full else out.distinct()


def partial_counts(reduced: Reduced, mode: str = "plain") -> list[int]:
    """Rows of the root and of the partials after each step: never falling for full heads."""
    steps = {s.move.leaf: s for s in reduced.steps}
    parts, counts = reduced.root, [reduced.root.count()]
    for m in reduced.plan.unwound(reduced.query):
        parts = take_back(parts, steps[m.leaf], mode)
        counts.append(parts.count())
    return counts
