"""Methods to compare with: filter after the whole join, plain SQL order, full semi-join reduction, the narrower earlier classes, and the cost of input and output alone."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame

from ..hypergraph import kind
from ..model import CompQuery, drop_self, filtered, split_unequal
from ..sources import drain
from ..operators.ranges import Condition, rank_block_join
from ..storage import stage
from .bags import best_grouping, grouped
from .planner import planned
from .reduction import reduce_query, unwind


def _test(q: CompQuery) -> str:
    ops = [f"({c.left}) {'<>' if c.unequal else '<' if c.strict else '<='} ({c.right})" for c in q.comparisons]
    return " and ".join(ops) or "true"


def _joined(q: CompQuery) -> DataFrame:
    left = [r.name for r in q.relations]
    df = filtered(q, left.pop(0))
    while left:
        nxt = next((n for n in left if set(df.columns) & set(q.relation(n).vars)), left[0])
        left.remove(nxt)
        other = filtered(q, nxt)
        on = [v for v in other.columns if v in df.columns]
        df = df.join(other, on) if on else df.crossJoin(other)
    return df


def _headed(df: DataFrame, q: CompQuery) -> DataFrame:
    out = df.select(*q.output)
    return out if q.full else out.distinct()


def late_filter(q: CompQuery) -> DataFrame:
    """The whole join is written before any comparison is looked at."""
    return _headed(stage(_joined(q), "whole-join").where(_test(q)), q)


def pushed_down(q: CompQuery) -> DataFrame:
    """What Catalyst makes of the query: comparisons go to the first join that has both sides."""
    return _headed(_joined(q).where(_test(q)), q)


def semijoin_reduced(q: CompQuery) -> DataFrame:
    """Semi-joins up and down the join tree, then joins; comparisons only at the end. The relations must be acyclic without their comparisons."""
    bare = CompQuery(q.relations, (), q.head, q.filters)
    b, plan = planned(bare)
    if plan is None:
        raise ValueError("the relations are cyclic")
    now = {r.name: filtered(b, r.name) for r in b.relations}
    for m in plan.moves:
        now[m.parent] = now[m.parent].join(now[m.leaf].select(*m.z).distinct(), list(m.z), "left_semi") if m.z else now[m.parent]
    out = now[plan.root]
    for m in reversed(plan.moves):
        if m.z:
            now[m.leaf] = now[m.leaf].join(now[m.parent].select(*m.z).distinct(), list(m.z), "left_semi")
        out = out.join(now[m.leaf], list(m.z)) if m.z else out.crossJoin(now[m.leaf])
    return _headed(out.where(_test(q)), q)


def short_only(q: CompQuery, mode: str = "auto") -> DataFrame:
    """The restricted method: full heads, and every comparison between neighbours of the chosen tree."""
    if not q.full:
        raise ValueError("a projected head is outside this baseline")
    parts = []
    for branch in split_unequal(q):
        b, plan = planned(branch)
        if plan is None or any(kind(b, plan.tree, j) == "long" for j in range(len(b.comparisons))):
            raise ValueError("a long comparison is outside this baseline")
        parts.append(unwind(reduce_query(b, plan), mode))
    return reduce(DataFrame.unionByName, parts)


def decomposed(q: CompQuery, mode: str = "auto") -> DataFrame:
    """The earlier method: relations are grouped until every comparison is short, at the price of wider bags."""
    parts = []
    for branch in split_unequal(q):
        b = drop_self(grouped(branch, best_grouping(branch, short_only=True)))
        b, plan = planned(b)
        parts.append(unwind(reduce_query(b, plan), mode))
    out = reduce(DataFrame.unionByName, parts)
    return out if q.full else out.distinct()


def short_pair(left: DataFrame, right: DataFrame, z: list[str], f: str, g: str, strict: bool = False) -> DataFrame:
    """Two neighbours with one comparison f <= g: rows of left in the order of f within each key, of which each right row reads a prefix. f and g are columns."""
    return rank_block_join(right, left, z, Condition(f, g, strict=strict))


def single_node(sql: str, tables: dict[str, str]) -> int:
    """Rows of a SQL query on one machine without Spark, over Parquet paths by table name; needs DuckDB, which is not a dependency of the library."""
    import duckdb

    c = duckdb.connect()
    for name, path in tables.items():
        c.execute(f"create view {name} as select * from '{path}'")
    return c.execute(f"select count(*) from ({sql})").fetchone()[0]


def io_floor(q: CompQuery, answer: DataFrame) -> None:
    """Read all inputs and write the answer: what no method can save."""
    for r in q.relations:
        drain(filtered(q, r.name))
    drain(answer)
