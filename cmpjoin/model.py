"""Queries: relations over shared variables, comparisons between sides of one relation each, and a head."""

from __future__ import annotations

import re
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

NAME = re.compile(r"'(?:[^']|'')*'|\"[^\"]*\"|[A-Za-z_][A-Za-z_0-9]*\s*\(?|\d[\w.]*")


@dataclass(frozen=True)
class Relation:
    """A DataFrame whose columns are variables. keys: variables that determine a row."""

    name: str
    df: DataFrame | None
    vars: tuple[str, ...]
    keys: tuple[str, ...] = ()


@dataclass(frozen=True)
class Comparison:
    """left <= right, or left < right if strict; sides are SQL expressions over variables. unequal: the two sides differ (split before planning)."""

    left: str
    right: str
    strict: bool = False
    unequal: bool = False


@dataclass(frozen=True)
class CompQuery:
    relations: tuple[Relation, ...] = ()
    comparisons: tuple[Comparison, ...] = ()
    head: tuple[str, ...] | None = None
    filters: dict[str, tuple[str, ...]] = field(default_factory=dict)

    def rel(self, name: str, df: DataFrame | None, vars: dict[str, str] | list[str] | tuple | None = None, keys: tuple | list = ()) -> CompQuery:
        """Add a relation. vars: {variable: column or SQL expression}, or a list of variables that are columns; without df (for hypergraph work only) a list."""
        if any(r.name == name for r in self.relations):
            raise ValueError(f"two relations are named {name}")
        if df is not None:
            mapping = vars if isinstance(vars, dict) else {v: v for v in (vars or df.columns)}
            df = df.select(*(F.expr(e).alias(v) for v, e in mapping.items()))
            names = tuple(mapping)
        else:
            names = tuple(vars or ())
        return replace(self, relations=(*self.relations, Relation(name, df, names, tuple(keys))))

    def cmp(self, left: str, op: str, right: str) -> CompQuery:
        """Add a comparison; op is one of <= < >= > <>. Terms stay on the side where they were written."""
        return replace(self, comparisons=(*self.comparisons, normalise(left, op, right)))

    def where(self, name: str, condition: str) -> CompQuery:
        """A condition on one relation alone."""
        return replace(self, filters=self.filters | {name: (*self.filters.get(name, ()), condition)})

    def select(self, *vars: str) -> CompQuery:
        return replace(self, head=tuple(vars))

    @property
    def all_vars(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(v for r in self.relations for v in r.vars))

    @property
    def output(self) -> tuple[str, ...]:
        return self.head if self.head is not None else self.all_vars

    @property
    def full(self) -> bool:
        return set(self.output) == set(self.all_vars)

    def relation(self, name: str) -> Relation:
        return next(r for r in self.relations if r.name == name)

    def validate(self) -> CompQuery:
        known = set(self.all_vars)
        for v in self.output:
            if v not in known:
                raise ValueError(f"head variable {v} is in no relation")
        for c in self.comparisons:
            for side in (c.left, c.right):
                if not homes(self, side):
                    raise ValueError(f"no single relation has all variables of {side!r}; group relations into a bag first")
        return self


def query() -> CompQuery:
    return CompQuery()


def normalise(left: str, op: str, right: str) -> Comparison:
    if op in ("<=", "<"):
        return Comparison(left, right, op == "<")
    if op in (">=", ">"):
        return Comparison(right, left, op == ">")
    if op in ("<>", "!="):
        return Comparison(left, right, True, True)
    raise ValueError(f"unknown comparison {op}")


def split_unequal(q: CompQuery) -> list[CompQuery]:
    """Branches without <>: each is either < or >. They are disjoint, so their union needs no distinct."""
    at = next((i for i, c in enumerate(q.comparisons) if c.unequal), None)
    if at is None:
        return [q]
    c, before, after = q.comparisons[at], q.comparisons[:at], q.comparisons[at + 1 :]
    both = (Comparison(c.left, c.right, True), Comparison(c.right, c.left, True))
    return [b for s in both for b in split_unequal(replace(q, comparisons=(*before, s, *after)))]


def copies(df: DataFrame, n: int) -> list[DataFrame]:
    """Logical copies for self-joins, each with attributes of its own."""
    return [df.select(*(F.col(c).alias(c) for c in df.columns)) for _ in range(n)]


def variables(expression: str, known: set[str] | tuple[str, ...]) -> set[str]:
    """Variables that occur in a SQL expression; function names and literals are not."""
    return {t for m in NAME.finditer(expression) if (t := m[0].strip()) in set(known)}


def homes(q: CompQuery, side: str) -> list[str]:
    """Relations that have all variables of a side."""
    need = variables(side, q.all_vars)
    return [r.name for r in q.relations if need <= set(r.vars)]


def drop_self(q: CompQuery) -> CompQuery:
    """Turn comparisons that one relation can decide into filters."""
    kept, filters = [], dict(q.filters)
    for c in q.comparisons:
        both = [n for n in homes(q, c.left) if n in homes(q, c.right)]
        if both:
            op = "<>" if c.unequal else "<" if c.strict else "<="
            filters[both[0]] = (*filters.get(both[0], ()), f"({c.left}) {op} ({c.right})")
        else:
            kept.append(c)
    return replace(q, comparisons=tuple(kept), filters=filters)


def filtered(q: CompQuery, name: str) -> DataFrame:
    df = q.relation(name).df
    for condition in q.filters.get(name, ()):
        df = df.where(condition)
    return df
