import random

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from cmpjoin import around, functions, sources, streaming
from cmpjoin.engine import count_by, evaluate
from cmpjoin.model import query
from cmpjoin.operators.ranges import Condition, cmp_anti, cmp_semi, residual_join
from cmpjoin.sources import equi_join

from .test_engine import SF, bag_of

TABLES = "region nation customer supplier part orders lineitem events embeddings pages".split()


@pytest.mark.parametrize("name", sorted(around.QUERIES))
def test_against_sql(spark, name):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    got = around.QUERIES[name](spark, SF)
    cols = ", ".join(f'"{x}"' for x in sorted(got.columns))
    rows = c.execute(f"select {cols} from ({around.SQL[name]})").fetchall()
    assert sorted(map(str, bag_of(got).elements())) == sorted(map(str, rows))


def test_cogroup_semi_anti(spark):
    rnd = random.Random(3)

    def rows(n):
        return [(rnd.choice([1, 2, 3, None]), rnd.choice([None, *range(9)]), k) for k in range(n)]

    r, parts = spark.createDataFrame(rows(40), "z int, at int, i int"), spark.createDataFrame(rows(40), "z int, bound int, j int")
    for above in (False, True):
        for strict in (False, True):
            c = Condition("at", "bound", above, strict)
            joined = residual_join(parts, r, ["z"], [c])
            assert bag_of(functions.cogroup_join(parts, r, ["z"], c)) == bag_of(joined)
            hit = {x.j for x in joined.select("j").distinct().collect()}
            assert {x.j for x in cmp_semi(parts, r, ["z"], c).collect()} == hit
            assert {x.j for x in cmp_anti(parts, r, ["z"], c).collect()} == set(range(40)) - hit
    with pytest.raises(Exception, match="too large"):
        functions.cogroup_join(parts, r, ["z"], Condition("at", "bound"), most=2).count()


def test_fold_and_side(spark):
    df = spark.createDataFrame([(1, 12), (1, 18), (1, None), (2, None), (None, 5)], "k int, v int").repartition(3)
    assert bag_of(functions.fold_by(df, ["k"], "v", np.gcd, "g")) == {(6, 1): 1, (5, None): 1}
    assert functions.fold_by(df.limit(0), ["k"], "v", np.gcd, "g").count() == 0
    twice = functions.side_udf(lambda v: 2.0 * v)
    assert {r[0] for r in df.select(twice("v")).collect()} == {24.0, 36.0, 10.0, None}


def test_extrema_pushed_in(spark):
    rnd = random.Random(5)

    def some(a, b):
        return spark.createDataFrame([(rnd.randint(0, 3), rnd.randint(0, 9)) for _ in range(25)], f"{a} int, {b} int")

    q = query().rel("a", some("u", "x")).rel("b", spark.createDataFrame([(u, w, rnd.randint(0, 9)) for u in range(4) for w in range(4)], "u int, w int, y int"))
    q = q.rel("c", some("w", "v")).cmp("x", "<=", "y").cmp("y", "<", "v")
    for kind in ("min", "max", "sum"):
        for value in ("v", "x", "y"):
            want = evaluate(q, "plain").groupBy("u").agg(getattr(F, kind)(value).alias("n"))
            assert bag_of(count_by(q, ["u"], value=value, kind=kind)) == bag_of(want)
    with pytest.raises(ValueError):
        count_by(q, ["u"], kind="min")


def test_strategies(spark, monkeypatch):
    a, b = spark.range(5), spark.range(3, 9)
    assert [equi_join(a, b, ["id"], s).count() for s in ("auto", "merge", "shuffle_hash", "broadcast")] == [2] * 4
    monkeypatch.setattr(sources, "BROADCAST", 1)
    assert "ResolvedHint (strategy=broadcast)" not in equi_join(a, b, ["id"], "broadcast")._jdf.queryExecution().analyzed().toString()
    with pytest.raises(ValueError):
        equi_join(a, b, ["id"], "nested")


def test_late_rows_and_own_state(spark):
    def at(hours):
        return spark.createDataFrame([(f"2024-01-{1 + h // 24:02d} {h % 24:02d}:30:00", 1) for h in hours], "t string, one int").select(F.col("t").cast("timestamp").alias("t"), "one")

    step = lambda s: streaming.tumbling(s, "t", "1 hour", [], [F.count(F.lit(1)).alias("n")])
    done, dropped = streaming.deliveries([at([1, 2, 30]), at([1, 29, 40]), at([60])], "t", "4 hours", step)
    # hour 1 was over when it came again, hour 29 was not
    assert dropped == 1
    assert {r.since.hour + 24 * (r.since.day - 1): r.n for r in done.collect()} == {1: 1, 2: 1, 29: 1, 30: 1, 40: 1}
