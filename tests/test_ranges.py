import datetime
import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

from cmpjoin.engine import evaluate
from cmpjoin.hypergraph import degree, explain_class, is_join_tree, join_trees, reducible, supporting_trees, tree_degree
from cmpjoin.model import copies, query
from cmpjoin.operators.ranges import Condition, dominance_agg, running_agg, running_agg_2level
from cmpjoin.plans import baselines
from cmpjoin.plans.bags import bag, bag_attr
from cmpjoin.plans.estimate import follows_keys, join_rows

from .test_engine import bag_of


def shape(**relations):
    q = query()
    for name, variables in relations.items():
        q = q.rel(name, None, variables.split())
    return q


CLASSES = {
    "chain, short": (shape(r1="p1 p2 t1", r2="p2 p3 t2", r3="p3 p4").cmp("t1", "<=", "t2"), 1, 1, 1),
    "chain, long": (shape(r1="x1 x2", r2="x2 x3", r3="x3 x4").cmp("x1", "<=", "x4"), 1, 1, 1),
    "hub with three leaves": (shape(r1="x1 x2 x3", r2="x1 x4 x5", r3="x2 x6 x7", r4="x3 x8 x9").cmp("x4", "<=", "x6").cmp("x7", "<=", "x8").cmp("x9", "<=", "x5"), 1, 0, None),
    "two on one leaf": (shape(r1="x1 x2 x3", r2="x3 x4 x5", r3="x5 x6").cmp("x1", "<=", "x4").cmp("x2", "<", "x6"), 1, 1, 2),
    "both ends": (shape(r1="x1 x2", r2="x2 x3", r3="x3 x4", r4="x4 x5").cmp("x1", "<=", "x4").cmp("x1", ">=", "x5"), 1, 0, None),
    "both ends, bagged": (bag(shape(r1="x1 x2", r2="x2 x3", r3="x3 x4", r4="x4 x5").cmp("x1", "<=", "x4").cmp("x1", ">=", "x5"), ("r1", "r2")), 1, 1, 2),
    "both ends, other bag": (bag(shape(r1="x1 x2", r2="x2 x3", r3="x3 x4", r4="x4 x5").cmp("x1", "<=", "x4").cmp("x1", ">=", "x5"), ("r2", "r3")), 1, 1, 2),
    "five relations": (shape(r1="x1 x2", r2="x2 x3 x7", r3="x2 x3 x4 x5", r4="x3 x6", r5="x3 x8").cmp("x1 - x2", "<=", "x3 * x4 + 2").cmp("least(2 * x2, x7)", "<=", "x6").cmp("x2", "<=", "x8"), 16, 16, 1),
}


@pytest.mark.parametrize("name", list(CLASSES))
def test_class_table(name):
    q, trees, supporting, d = CLASSES[name]
    every = join_trees(q)
    assert (len(every), len(supporting_trees(q)), degree(q)) == (trees, supporting, d)
    assert all(is_join_tree(q, t) for t in every) and explain_class(q)
    assert all(reducible(q, t) for t in supporting_trees(q))
    if name == "five relations":
        assert Counter(tree_degree(q, t) for t in every) == {1: 6, 2: 10}


VALUES = {
    "int": lambda r: r.randint(0, 9),
    "double": lambda r: r.choice([0.5, -1.25, 3.0, 7.75, 100.0]),
    "string": lambda r: r.choice(["", "a", "ab", "b", "é", "zz"]),
    "date": lambda r: datetime.date(2024, 1, 1) + datetime.timedelta(days=r.randint(0, 8)),
    "decimal(8,2)": lambda r: __import__("decimal").Decimal(r.randint(-300, 300)) / 100,
}


@pytest.mark.parametrize("kind", list(VALUES))
def test_two_levels_equal_one(spark, kind):
    """Any type that can be ordered, in-memory input, ties, nulls, both directions, strict or not."""
    rnd = random.Random(kind)

    def rows(n):
        return [(rnd.choice([1, 1, 2, None]), None if rnd.random() < 0.1 else VALUES[kind](rnd), rnd.randint(0, 99)) for _ in range(n)]

    points, probes = spark.createDataFrame(rows(60), f"z int, at {kind}, v int"), spark.createDataFrame(rows(40), f"z int, bound {kind}, id int")
    for agg, value, above, strict in (("min", "v", False, False), ("max", "v", True, True), ("count", None, True, False), ("sum", "v", False, True)):
        c = Condition("at", "bound", above, strict)
        assert bag_of(running_agg_2level(points, probes, ["z"], c, agg, value, "out", 4)) == bag_of(running_agg(points, probes, ["z"], c, agg, value, "out"))
    flags = points.withColumn("v", F.col("v") > 50)
    c = Condition("at", "bound")
    assert bag_of(running_agg_2level(flags, probes, ["z"], c, "bool_or", "v", "out", 4)) == bag_of(running_agg(flags, probes, ["z"], c, "bool_or", "v", "out"))
    assert bag_of(dominance_agg(points, probes, ["z"], [c], "min", "v", "out", wide=True)) == bag_of(running_agg(points, probes, ["z"], c, "min", "v", "out"))


def test_no_task_has_all_rows_of_a_keyless_edge(spark):
    """Windows of relations that share nothing are dealt over buckets, and the answers are those of the plain join."""
    rnd = random.Random(9)
    q = query().rel("a", spark.createDataFrame([(k, rnd.randint(0, 500)) for k in range(150)], "i int, x int"), ["i", "x"])
    q = q.rel("b", spark.createDataFrame([(k, rnd.randint(0, 500)) for k in range(120)], "j int, y int"), ["j", "y"]).cmp("x + 300", "<", "y")
    want = bag_of(baselines.pushed_down(q))
    df = evaluate(q, "block", staged=False)
    assert bag_of(df) == bag_of(evaluate(q, "reduced")) == want
    windows = [line for line in df._jdf.queryExecution().optimizedPlan().toString().split("\n") if "Window [" in line]
    over = [w.split("], [")[1] for w in windows]
    assert windows and all("__b" in x or "__s" in w or "__before" in w for x, w in zip(over, windows, strict=True))


@pytest.mark.parametrize("seed", range(5))
def test_random_trees(spark, seed):
    """Two to five relations on a random tree, up to four comparisons: every way of evaluation gives the plain join's answers."""
    rnd = random.Random(100 + seed)
    n = 2 + seed % 4
    q, names = query(), []
    for k in range(n):
        link = [f"k{rnd.randrange(k)}"] if k else []
        columns = [f"k{k}", f"v{k}", *link]
        rows = [tuple(None if rnd.random() < 0.04 else rnd.randint(0, 2) for _ in columns) for _ in range(8)]
        q = q.rel(f"r{k}", spark.createDataFrame(rows, ", ".join(f"{c} int" for c in columns)))
        names.append(f"v{k}")
    for _ in range(rnd.randint(1, min(4, n))):
        a, b = rnd.sample(names, 2)
        q = q.cmp(a, rnd.choice(["<=", "<", ">=", ">", "<>"]) if n < 4 else rnd.choice(["<=", ">"]), b)
    want = bag_of(baselines.pushed_down(q))
    for mode in ("auto", "reduced", "block"):
        assert bag_of(evaluate(q, mode, staged=False)) == want, mode


def test_estimates(spark):
    rows = [(k % 5, k) for k in range(100)]
    a, b = spark.createDataFrame(rows, "z int, x int"), spark.createDataFrame(rows, "z int, y int")
    q = query().rel("a", a).rel("b", b)
    assert join_rows(q) == (200.0, 2000.0) and not follows_keys(q)
    c = query().rel("a", a).rel("b", b.dropDuplicates(["z"]), keys=["z"])
    assert follows_keys(c) and join_rows(c) == (105.0, 100.0)
    one, two = copies(a, 2)
    assert one.join(two, one.z == two.z).count() == 2000
    wide = bag_attr(bag(q, ("a", "b")), "a+b", "both", "x + y")
    assert wide.relations[0].df.where("both <> x + y").count() == 0
    with pytest.raises(ValueError):
        bag(query().rel("a", a).rel("c", b.select(F.col("z").alias("w"))), ("a", "c"))
    pair = baselines.short_pair(a, b, ["z"], "x", "y")
    assert pair.count() == a.join(b, "z").where("x <= y").count()


def test_single_node(tmp_path, spark):
    spark.range(7).write.parquet(f"{tmp_path}/t")
    assert baselines.single_node("select a.id from t a join t b on a.id < b.id", {"t": f"{tmp_path}/t/*.parquet"}) == 21
