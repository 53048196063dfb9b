"""Range search as windows and equi-joins.

Points and probes meet under a key z. A condition is one-sided: a coordinate of the point against a bound of the probe. Rows with a null coordinate or
bound never match and leave before positions are given. One condition is a running aggregate over the union of points and probes, ordered by
coordinate; more conditions are taken apart one at a time: points are ranked, each point goes to the dyadic nodes over its rank, each probe
to the few nodes that make up its prefix, and the rest is decided inside the nodes.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Ranks that share one block in rank-block joins.
BLOCK = 64


@dataclass(frozen=True)
class Condition:
    """point <= bound (or >=, if above), without equality if strict. point and bound are columns of points and probes."""

    point: str
    bound: str
    above: bool = False
    strict: bool = False

    def holds(self, point: Column, bound: Column) -> Column:
        if self.above:
            return point > bound if self.strict else point >= bound
        return point < bound if self.strict else point <= bound


class Semigroup:
    """A named commutative aggregate with its running form."""

    KINDS = {"min": F.min, "max": F.max, "sum": F.sum, "count": F.count, "bool_or": F.bool_or, "max_by": None}

    def __init__(self, name: str):
        if name not in self.KINDS:
            raise ValueError(f"unknown semigroup {name}")
        self.name = name

    def over(self, value: Column, by: Column | None = None) -> Column:
        return F.max_by(value, by) if self.name == "max_by" else self.KINDS[self.name](value)

    def fold(self, value: Column, by: Column | None = None) -> Column:
        """Combine results of parts."""
        return F.sum(value) if self.name == "count" else self.over(value, by)


def _struct(df: DataFrame) -> Column:
    return F.struct(*(F.col(f"`{c}`") for c in df.columns))


def _with_keys(points: DataFrame, z: list[str]) -> DataFrame:
    """A null key equals nothing, whereas windows put nulls into one group: points with one leave."""
    return reduce(lambda d, k: d.where(F.col(k).isNotNull()), z, points)


def _union(points: DataFrame, probes: DataFrame, z: list[str], c: Condition, value: Column) -> DataFrame:
    """Tagged rows (z, __at, __probe, __v, __p, __q): __probe orders ties so that a probe sees the points it should."""
    p = _with_keys(points, z).where(F.col(c.point).isNotNull()).select(*z, F.col(c.point).alias("__at"), F.lit(False).alias("__probe"), value.alias("__v"), _struct(points).alias("__p"))
    q = probes.where(F.col(c.bound).isNotNull()).select(*z, F.col(c.bound).alias("__at"), F.lit(True).alias("__probe"), _struct(probes).alias("__q"))
    return p.unionByName(q, allowMissingColumns=True)


def _order(c: Condition) -> list[Column]:
    at = F.col("__at").desc() if c.above else F.col("__at").asc()
    return [at, F.col("__probe").desc() if c.strict else F.col("__probe").asc()]


def running_agg(points: DataFrame, probes: DataFrame, z: list[str], c: Condition, agg: str, value: str | None, out: str, keep_empty: bool = False) -> DataFrame:
    """Probes with `out`, the aggregate of value over the points that satisfy c; probes without any are dropped unless keep_empty. One shuffle on z."""
    v = F.lit(1) if value is None else F.col(value)
    slim = points.select(*z, F.col(c.point).alias("__pt"), v.alias("__val"))
    rows = _union(slim, probes, z, Condition("__pt", c.bound, c.above, c.strict), F.col("__val")).drop("__p")
    w = Window.partitionBy(*z).orderBy(*_order(c)).rowsBetween(Window.unboundedPreceding, 0)
    done = rows.withColumn("__r", Semigroup(agg).over(F.col("__v")).over(w)).where("__probe")
    if agg == "count":
        done = done.withColumn("__r", F.coalesce("__r", F.lit(0)))
        done = done if keep_empty else done.where("__r > 0")
    elif not keep_empty:
        done = done.where("__r is not null")
    return done.select("__q.*", F.col("__r").alias(out))


def _bucket(points: DataFrame, at: str, buckets: int, above: bool) -> Callable[[str], Column]:
    """Bucket number of a value along a condition's order, by cut points among the distinct values of points, of any type that can be ordered. A bounded sample by hash gives the cut points; they
    decide how evenly work is dealt, not what comes out."""
    found = points.select(F.col(at).alias("__v")).where("__v is not null").distinct().orderBy(F.xxhash64("__v"), "__v").limit(64 * buckets).collect()
    values = sorted(r[0] for r in found)
    cuts = sorted({values[len(values) * i // buckets] for i in range(1, buckets)}) if values else []
    splits = F.array(*map(F.lit, cuts)).cast(f"array<{points.schema[at].dataType.simpleString()}>")

    def number(col: str) -> Column:
        # equal values share a bucket
        b = F.size(F.filter(splits, lambda s: s < F.col(col)))
        return (-b if above else b).cast("int")

    return number


def running_agg_2level(points: DataFrame, probes: DataFrame, z: list[str], c: Condition, agg: str, value: str | None, out: str, buckets: int = 64) -> DataFrame:
    """running_agg for keys too large for one task: equal coordinates are summed first and equal bounds asked once; the rest is cut into buckets, and each bucket starts from what came before it."""
    if agg == "max_by":
        raise ValueError("max_by has no two-level form")
    s, fold = Semigroup(agg), "sum" if agg in ("count", "sum") else agg
    v = F.lit(1) if value is None else F.col(value)
    p = _with_keys(points, z).where(F.col(c.point).isNotNull()).select(*z, F.col(c.point).alias("__pt"), v.alias("__val")).groupBy(*z, "__pt").agg(s.over(F.col("__val")).alias("__val"))
    q = probes.where(F.col(c.bound).isNotNull()).select(*z, F.col(c.bound).alias("__bd")).distinct()
    number = _bucket(points, c.point, buckets, c.above)
    p, q = p.withColumn("__b", number("__pt")), q.withColumn("__b", number("__bd"))
    inside = running_agg(p, q, [*z, "__b"], Condition("__pt", "__bd", c.above, c.strict), fold, "__val", "__in", keep_empty=True)
    sums = p.groupBy(*z, "__b").agg(Semigroup(fold).over(F.col("__val")).alias("__s"))
    asked = q.select(*z, "__b").distinct()
    both = sums.withColumn("__probe", F.lit(False)).unionByName(asked.withColumn("__probe", F.lit(True)), allowMissingColumns=True)
    w = Window.partitionBy(*z).orderBy("__b", F.col("__probe").desc()).rowsBetween(Window.unboundedPreceding, 0)
    carry = both.withColumn("__before", Semigroup(fold).over(F.col("__s")).over(w)).where("__probe").select(*z, "__b", "__before")
    done = inside.join(carry, [*z, "__b"], "left")
    name = {"min": "least", "max": "greatest"}.get(agg)
    if name:
        r = getattr(F, name)("__in", "__before")
    elif agg == "bool_or":
        r = F.coalesce(F.col("__in") | F.col("__before"), "__in", "__before")
    else:
        r = F.when(F.col("__in").isNull() & F.col("__before").isNull(), None).otherwise(F.coalesce("__in", F.lit(0)) + F.coalesce("__before", F.lit(0)))
    done = done.select(*z, F.col("__bd").alias("__at"), r.alias(out))
    done = done.where(F.col(out) > 0) if agg == "count" else done.where(F.col(out).isNotNull())
    return probes.withColumn("__at", F.col(c.bound)).join(done, [*z, "__at"]).select(*probes.columns, out)


def _positions(r: DataFrame, z: list[str], c: Condition, wide: bool) -> DataFrame:
    """r with __pos, its place along the condition's order within z. wide: buckets are numbered each for itself and start where those before them end."""
    along = F.col(c.point).desc() if c.above else F.col(c.point).asc()
    if not wide:
        return r.withColumn("__pos", F.row_number().over(Window.partitionBy(*z).orderBy(along)) - 1)
    r = r.withColumn("__b", _bucket(r, c.point, 64, c.above)(c.point))
    sizes = r.groupBy(*z, "__b").agg(F.count(F.lit(1)).alias("__c"))
    before = F.coalesce(F.sum("__c").over(Window.partitionBy(*z).orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    sizes = sizes.select(*z, "__b", before.alias("__before"))
    numbered = r.withColumn("__pos", F.row_number().over(Window.partitionBy(*z, "__b").orderBy(along)) - 1)
    return numbered.join(sizes, [*z, "__b"]).withColumn("__pos", F.col("__pos") + F.col("__before")).drop("__b", "__before")


def _taken_apart(points: DataFrame, probes: DataFrame, z: list[str], c: Condition, depth: int) -> tuple[DataFrame, DataFrame, list[str]]:
    """Points and probes with node columns, such that a point and a probe that satisfy c meet in exactly one node."""
    level, node = f"__l{depth}", f"__n{depth}"
    rows = _union(points, probes, z, c, F.lit(1))
    order = Window.partitionBy(*z).orderBy(*_order(c))
    rows = rows.withColumn("__k", F.coalesce(F.sum(F.when(~F.col("__probe"), 1)).over(order.rowsBetween(Window.unboundedPreceding, 0)), F.lit(0)))
    rows = rows.withColumn("__n", F.count(F.when(~F.col("__probe"), 1)).over(Window.partitionBy(*z)))
    top = F.expr("cast(floor(log2(greatest(__n, 1))) as int)")
    # a prefix of k ranks is one node for each bit of k, and such nodes have even numbers on their level
    held = F.expr("filter(sequence(0, __top), b -> (shiftright(__k - 1, b) & 1) = 0)")
    asked = F.expr("filter(sequence(0, __top), b -> (shiftright(__k, b) & 1) = 1)")
    rows = rows.withColumn("__top", top)
    p = rows.where(~F.col("__probe")).select("__p", "__k", F.explode(held).alias(level)).select("__p.*", level, F.expr(f"shiftright(__k - 1, {level})").alias(node))
    q = rows.where("__probe and __k > 0").select("__q", "__k", F.explode(asked).alias(level)).select("__q.*", level, F.expr(f"shiftright(__k, {level} + 1) * 2").alias(node))
    return p, q, [*z, level, node]


def dominance_agg(points: DataFrame, probes: DataFrame, z: list[str], conditions: list[Condition], agg: str, value: str | None, out: str, wide: bool = False) -> DataFrame:
    """Probes with the aggregate of value over the points that satisfy all conditions; probes without any are dropped. wide: a key may be too large for one task (one condition only)."""
    if not conditions:
        v = F.lit(1) if value is None else F.col(value)
        return probes.join(points.groupBy(*z).agg(Semigroup(agg).over(v).alias(out)).where(F.col(out).isNotNull()), z)
    if len(conditions) == 1:
        return (running_agg_2level if wide and agg != "max_by" else running_agg)(points, probes, z, conditions[0], agg, value, out)
    columns = probes.columns
    # rows that are equal in all columns may be numbered in any order
    numbered = probes.withColumn("__id", F.row_number().over(Window.partitionBy(*z).orderBy(*(F.col(f"`{x}`") for x in columns))))
    p, q, key = points, numbered, list(z)
    for depth, c in enumerate(conditions[:-1]):
        p, q, key = _taken_apart(p, q, key, c, depth)
    found = running_agg(p, q, key, conditions[-1], agg, value, "__r")
    parts = found.groupBy(*z, "__id").agg(Semigroup(agg).fold(F.col("__r")).alias(out), F.first(F.struct(*(F.col(f"`{x}`") for x in columns))).alias("__row"))
    return parts.select("__row.*", out)


def residual_join(parts: DataFrame, r: DataFrame, z: list[str], conditions: list[Condition]) -> DataFrame:
    """Plain form: join on z, then test."""
    joined = parts.join(r, z)
    for c in conditions:
        joined = joined.where(c.holds(F.col(c.point), F.col(c.bound)))
    return joined


def rank_block_join(parts: DataFrame, r: DataFrame, z: list[str], c: Condition, block: int = BLOCK, wide: bool = False) -> DataFrame:
    """parts joined with the rows of r that satisfy c: at most one block more than the answer is read for each part.

    Rows of r are numbered along the condition's order within z; a part's matches are its first k. The join is on (z, block). wide: a key may be too large for one task.
    """
    r = r.where(F.col(c.point).isNotNull())
    placed = _positions(r, z, c, wide).withColumn("__blk", F.floor(F.col("__pos") / block))
    counted = (running_agg_2level if wide else running_agg)(r, parts, z, c, "count", None, "__k")
    wanted = counted.withColumn("__blk", F.explode(F.sequence(F.lit(0).cast("bigint"), F.floor((F.col("__k") - 1) / block))))
    return wanted.join(placed, [*z, "__blk"]).where(F.col("__pos") < F.col("__k")).drop("__k", "__pos", "__blk")


def dominance_join(parts: DataFrame, r: DataFrame, z: list[str], conditions: list[Condition], block: int = BLOCK, wide: bool = False) -> DataFrame:
    """parts joined with the rows of r that satisfy all conditions, each pair once. wide: see rank_block_join; one condition only."""
    if not conditions:
        return parts.join(r, z)
    p, q, key = r, parts, list(z)
    for depth, c in enumerate(conditions[:-1]):
        p, q, key = _taken_apart(p, q, key, c, depth)
    return rank_block_join(q, p, key, conditions[-1], block, wide and len(conditions) == 1).drop(*(k for k in key if k not in z))


def array_prefix_join(parts: DataFrame, r: DataFrame, z: list[str], c: Condition, most: int = 10_000) -> DataFrame:
    """Sorted arrays per key and a prefix of them; for groups known to be small only, larger ones raise."""
    rest = [x for x in r.columns if x not in z]
    r = r.where(F.col(c.point).isNotNull())
    packed = r.groupBy(*z).agg(F.sort_array(F.collect_list(F.struct(F.col(c.point).alias("__at"), F.struct(*rest).alias("__r"))), asc=not c.above).alias("__list"))
    packed = packed.withColumn("__list", F.when(F.size("__list") <= most, F.col("__list")).otherwise(F.raise_error(F.lit("a group is too large for an array"))))
    wanted = running_agg(r, parts, z, c, "count", None, "__k")
    return wanted.join(packed, z).withColumn("__m", F.explode(F.slice("__list", F.lit(1), F.col("__k").cast("int")))).select(*parts.columns, "__m.__r.*")


def between_counts(points: DataFrame, probes: DataFrame, z: list[str], at: str, low: str, high: str, strict_low: bool = False, strict_high: bool = False) -> DataFrame:
    """Probes with __lo and __hi: the matching points of each are ranks __lo + 1 to __hi along `at`."""
    below = running_agg(points, probes, z, Condition(at, low, strict=not strict_low), "count", None, "__lo", keep_empty=True)
    return running_agg(points, below, z, Condition(at, high, strict=strict_high), "count", None, "__hi", keep_empty=True).where("__hi > __lo")


def interval_join(parts: DataFrame, r: DataFrame, z: list[str], at: str, low: str, high: str, strict_low: bool = False, strict_high: bool = False, block: int = BLOCK) -> DataFrame:
    """parts joined with rows of r whose `at` lies between low and high, by one interval of ranks."""
    r = r.where(F.col(at).isNotNull())
    placed = r.withColumn("__pos", F.row_number().over(Window.partitionBy(*z).orderBy(at)) - 1).withColumn("__blk", F.floor(F.col("__pos") / block))
    wanted = between_counts(r, parts, z, at, low, high, strict_low, strict_high).withColumn("__blk", F.explode(F.sequence(F.floor(F.col("__lo") / block), F.floor((F.col("__hi") - 1) / block))))
    return wanted.join(placed, [*z, "__blk"]).where("__pos >= __lo and __pos < __hi").drop("__lo", "__hi", "__pos", "__blk")


def range_join(left: DataFrame, right: DataFrame, at: str, low: str, high: str, width: float, on: list[str] | None = None) -> DataFrame:
    """Without keys: numeric intervals of left are cut into cells of one width, points of right fall into one cell; with keys, by ranks."""
    if on:
        return interval_join(left, right, on, at, low, high)
    cells = left.where(F.col(low) <= F.col(high)).withColumn("__cell", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return cells.join(right.withColumn("__cell", F.floor(F.col(at) / width)), "__cell").where(F.col(at).between(F.col(low), F.col(high))).drop("__cell")


def asof_join(left: DataFrame, right: DataFrame, z: list[str], at: str, seen: str, strict: bool = False, prefix: str = "last_") -> DataFrame:
    """left with the columns of the latest right row of the key whose `seen` is not after `at`; nulls where there is none. Ties take the largest row."""
    rest = [x for x in right.columns if x not in z]
    points = right.where(F.col(seen).isNotNull()).select(*z, F.col(seen).alias("__pt"), F.struct(F.col(seen).alias("__seen"), F.struct(*rest).alias("r")).alias("__val"))
    lost = left.where(F.col(at).isNull())
    found = running_agg(points, left, z, Condition("__pt", at, strict=strict), "max", "__val", "__hit", keep_empty=True)
    out = found.unionByName(lost, allowMissingColumns=True)
    return out.select(*left.columns, *(F.col(f"__hit.r.{x}").alias(prefix + x) for x in rest))


def _helped(left: DataFrame, right: DataFrame, z: list[str], c: Condition) -> tuple[DataFrame, Column]:
    """left with the one value of each key of right that decides c: the least point, or the greatest where points lie above."""
    best = (F.max if c.above else F.min)(c.point)
    return left.join(right.groupBy(*z).agg(best.alias("__h")).where("__h is not null"), z, "left"), c.holds(F.col("__h"), F.col(c.bound))


def cmp_semi(left: DataFrame, right: DataFrame, z: list[str], c: Condition) -> DataFrame:
    """Rows of left that have a row of right with their key that satisfies c: points are of right, bounds of left."""
    rows, holds = _helped(left, right, z, c)
    return rows.where(holds).select(*left.columns)


def cmp_anti(left: DataFrame, right: DataFrame, z: list[str], c: Condition) -> DataFrame:
    """Rows of left that have none; null keys and bounds match nothing, so their rows are kept."""
    rows, holds = _helped(left, right, z, c)
    return rows.where(~F.coalesce(holds, F.lit(False))).select(*left.columns)
