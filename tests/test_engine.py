import random
from collections import Counter

import duckdb
import pytest

from cmpjoin import catalog, workloads
from cmpjoin.cursor import enumerate_rows
from cmpjoin.engine import evaluate, exists, first, prepare
from cmpjoin.hypergraph import degree, gyo, supporting_trees
from cmpjoin.measures import within
from cmpjoin.model import query
from cmpjoin.plans import baselines
from cmpjoin.plans.bags import decompositions, width
from cmpjoin.plans.planner import planned
from cmpjoin.plans.reduction import partial_counts, reduce_query, unwind
from cmpjoin.sqlfront import from_sql

SF = "/root/testdata/sf0.001"


def bag_of(df):
    return Counter(tuple(r) for r in df.select(*sorted(df.columns)).collect())


def chain(spark):
    r1 = spark.createDataFrame([(1, 2), (2, 2), (3, 2)], "x1 int, x2 int")
    r2 = spark.createDataFrame([(1, 2), (2, 1), (2, 2)], "x2 int, x3 int")
    r3 = spark.createDataFrame([(1, 0), (2, 1), (2, 2)], "x3 int, x4 int")
    return query().rel("r1", r1).rel("r2", r2).rel("r3", r3).cmp("x1", "<=", "x4")


def test_chain_by_hand(spark):
    q = chain(spark)
    want = {(1, 2, 2, 1): 1, (1, 2, 2, 2): 1, (2, 2, 2, 2): 1}
    for mode in ("auto", "reduced", "plain", "block", "array"):
        assert bag_of(evaluate(q, mode)) == want
    assert exists(q) and first(q, 2).count() == 2
    assert not exists(q.cmp("x1", ">=", "x4 + 5"))
    assert prepare(q)[0].root.count() >= 1


def test_classes():
    c = query().rel("r1", None, ["x1", "x2"]).rel("r2", None, ["x2", "x3"]).rel("r3", None, ["x3", "x4"]).cmp("x1", "<=", "x4")
    assert degree(c) == 1 and planned(c)[1].complexity() == {"preprocess": 1, "delay": 0}
    p = c.rel("r4", None, ["x4", "x5"]).cmp("x1", ">=", "x5")
    assert not supporting_trees(p) and width(p) == 2.0
    assert (("r1", "r2"), ("r3",), ("r4",)) in [tuple(sorted(g)) for g in decompositions(p)]
    t = query().rel("a", None, ["x", "y"]).rel("b", None, ["y", "z"]).rel("c", None, ["z", "x"])
    assert not gyo(t)[0] and width(t) is not None


@pytest.mark.parametrize("seed", range(4))
def test_random_against_pushdown(spark, seed):
    """Ties, nulls, strict forms, repeated rows, projections; every mode and baseline agrees."""
    rnd = random.Random(seed)

    def rows(n):
        return [tuple(None if rnd.random() < 0.05 else rnd.randint(0, 3) for _ in range(3)) for _ in range(n)]

    q = query()
    for k in range(3):
        q = q.rel(f"r{k}", spark.createDataFrame(rows(14), f"k{k} int, k{k + 1} int, v{k} int"))
    q = q.cmp("v0", rnd.choice(["<=", "<", ">=", ">"]), "v2").cmp("v0", rnd.choice(["<", ">="]), "v1 + 1")
    want = bag_of(baselines.pushed_down(q))
    for mode in ("auto", "reduced", "plain", "block"):
        assert bag_of(evaluate(q, mode, staged=mode == "reduced")) == want
    assert bag_of(baselines.late_filter(q)) == bag_of(baselines.semijoin_reduced(q)) == bag_of(baselines.decomposed(q)) == want
    b, plan = planned(q)
    counts = partial_counts(reduce_query(b, plan))
    assert counts == sorted(counts) and counts[-1] == sum(want.values())
    p = q.select("k0", "k1")
    assert bag_of(evaluate(p, "reduced")) == bag_of(evaluate(p)) == bag_of(baselines.pushed_down(p))


def test_refusals(spark):
    q = chain(spark)
    with pytest.raises(ValueError):
        baselines.short_only(q)
    b, plan = planned(q.select("x1"))
    with pytest.raises(ValueError):
        unwind(reduce_query(b, plan), limit=1)


@pytest.mark.parametrize("name", ["w3", "w5p", "w6", "w7", "w8", "w9", "w10", "w12", "w13", "w14", "w15", "w16", "w3_reduced", "w5_reduced", "w6_block", "w7_reduced", "w10_reduced", "w14_reduced", "w14a_reduced", "w1_late_filter", "w1_decomposed", "w6_short_only", "wex31", "wex31_reduced", "keyless_reduced"])
def test_workload(spark, name):
    c = duckdb.connect()
    for t in ("nation", "customer", "supplier", "part", "orders", "lineitem", "events"):
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    got = workloads.queries()[name](spark, SF)
    r = c.execute(workloads.SQL[name])
    names = [d[0] for d in r.description]
    at = [names.index(x) for x in sorted(names)]
    assert sorted(got.columns) == sorted(names)
    assert bag_of(got) == Counter(tuple(row[i] for i in at) for row in r.fetchall())


@pytest.mark.parametrize("name", ["w1_all_k0", "w1_all_k8", "w3_all_k8", "w2_k8", "w2_all_k0", "w15_all"])
def test_whole_edge_table(spark, tmp_path, name):
    """Graph workloads over lines of every flag, on a small table that the SQL can join."""
    rnd = random.Random(3)
    lines = [(o, n, rnd.randint(1, 14), rnd.choice("RAN")) for o in range(22) for n in range(rnd.randint(2, 6))]
    lines += [(100 + k, n, p, "R") for k, pair in enumerate([(1, 2), (2, 3), (1, 3), (3, 4), (4, 1), (3, 1)]) for n, p in enumerate(pair)]
    lines += [(200 + k, n, p, "A") for k in range(1, 15) for n, p in enumerate((k, 20))]
    lines += [(300 + k, n, rnd.randint(1, 7), "R") for k in range(9) for n in range(3)]
    spark.createDataFrame(lines, "l_orderkey bigint, l_linenumber int, l_partkey bigint, l_returnflag string").write.parquet(f"{tmp_path}/lineitem.parquet")
    c = duckdb.connect()
    c.execute(f"create view lineitem as select * from '{tmp_path}/lineitem.parquet/*.parquet'")
    got = workloads.queries()[name](spark, str(tmp_path))
    columns = sorted(got.columns)
    want = Counter(c.execute(f"select {', '.join(columns)} from ({workloads.oracle_sql()[name]})").fetchall())
    assert bag_of(got) == want
    assert want


def test_block_mode_has_no_nested_loop(spark):
    df = evaluate(workloads.w13(spark, SF), "block")
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan
    assert bag_of(df) == bag_of(evaluate(workloads.w13(spark, SF), "plain"))


@pytest.mark.parametrize("name", ["w1", "w3", "w5", "w6", "w16"])
def test_cursor(spark, name):
    """Same answers as the distributed run; with one comparison a removal, the delay does not follow the data."""
    q = workloads.BUILDERS[name](spark, SF)
    b, plan = planned(q)
    reduced = reduce_query(b, plan)
    got = list(enumerate_rows(reduced))
    at = [b.output.index(v) for v in sorted(b.output)]
    assert Counter(tuple(a[i] for i in at) for _, a in got) == bag_of(evaluate(q))
    if plan.complexity()["delay"] == 0:
        assert max((s for s, _ in got), default=0) <= 4 * len(q.relations)


def test_time_limit(spark):
    assert within(spark, 60, lambda: spark.range(5).count()) == 5
    assert within(spark, 1, lambda: spark.range(10**12).selectExpr("sum(xxhash64(id) % 7)").collect()) is None
    with pytest.raises(ZeroDivisionError):
        within(spark, 60, lambda: 1 // 0)


@pytest.mark.parametrize("name", ["sql_w7", "sql_distinct", "w6_count", "w16_count", "w14a_count", "w6_sum", "short_pair"])
def test_front_end_and_counts(spark, name):
    check_against_sql(spark, name)


@pytest.mark.parametrize("name", sorted(catalog.OPERATORS))
def test_operators(spark, name):
    check_against_sql(spark, name)


def test_sql_refusals(spark):
    t = {"r": spark.createDataFrame([(1, 2)], "a int, b int")}
    for text in ("select r.c from r", "select x.a from r x, r y where x.a + y.a < 3", "select x.a from r x, r x", "delete from r"):
        with pytest.raises(ValueError):
            from_sql(t, text)


def check_against_sql(spark, name):
    c = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events"):
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    got = catalog.queries()[name](spark, SF)
    r = c.execute(catalog.oracle_sql()[name])
    names = [d[0] for d in r.description]
    assert sorted(got.columns) == sorted(names)
    at = [names.index(x) for x in sorted(names)]
    assert bag_of(got) == Counter(tuple(row[i] for i in at) for row in r.fetchall())
