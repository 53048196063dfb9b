"""Workloads on the given tables: queries with the traits of the experiments, and the same in SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .engine import aggregate, evaluate, evaluate_disjoint
from .model import CompQuery, query
from .plans.bags import auxiliary, bag, heavy_light, triangles
from .plans.baselines import decomposed, late_filter, pushed_down, semijoin_reduced, short_only
from .sources import degrees, table
from .storage import stage

# Derived relations


def succ(spark: SparkSession, sf_dir: str, returned_only: bool = True) -> DataFrame:
    """Distinct pairs of consecutive parts of an order."""
    lines = table(spark, sf_dir, "lineitem")
    lines = lines.where("l_returnflag = 'R'") if returned_only else lines
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey")
    return lines.select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(w).alias("dst")).where("src <> dst").distinct()


def handoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Event and next event of one type, of different users. Types are few: their windows are as long as the table allows."""
    w = Window.partitionBy("event_type").orderBy("ts", "event_id")
    e = table(spark, sf_dir, "events").select(F.col("user_id").alias("p1"), F.lead("user_id").over(w).alias("p2"), F.col("ts").alias("t"), F.col("value").alias("v"))
    return e.where("p1 <> p2")


SUCC_SQL = """succ as (select distinct src, dst from (select l_partkey as src, lead(l_partkey) over (partition by l_orderkey order by l_linenumber, l_partkey) as dst
  from lineitem where l_returnflag = 'R') where src <> dst),
o as (select src as node, count(*) as deg from succ group by src),
i as (select dst as node, count(*) as deg from succ group by dst)"""
HANDOFF_SQL = """h as (select * from (select user_id as p1, lead(user_id) over (partition by event_type order by ts, event_id) as p2, ts as t, value as v from events) where p1 <> p2)"""


def path(spark: SparkSession, sf_dir: str, length: int, extra: dict[int, tuple[str, ...]], returned_only: bool = True) -> CompQuery:
    """Path x1 .. x(length+1). extra: per edge number the degrees that it carries, such as o1 (out-degree of x1) or i4 (in-degree of x4)."""
    edges = stage(succ(spark, sf_dir, returned_only), "edges")
    used = {n[0] for names in extra.values() for n in names}
    deg = {k: stage(degrees(edges, end), "degrees") for k, end in (("o", "src"), ("i", "dst")) if k in used}
    q = query()
    for e in range(1, length + 1):
        df = edges.select(F.col("src").alias(f"x{e}"), F.col("dst").alias(f"x{e + 1}"))
        for name in extra.get(e, ()):
            node = f"x{name[1:]}"
            df = df.join(deg[name[0]].select(F.col("node").alias(node), F.col("deg").alias(name)), node)
        names = [f"x{e}", f"x{e + 1}", *extra.get(e, ())]
        q = q.rel(f"r{e}", df, names)
    return q


def path_sql(length: int, extra: dict[int, tuple[str, ...]], where: str, head: str | None = None) -> str:
    names = [n for e in sorted(extra) for n in extra[e]]
    columns = head or ", ".join([*(f"r{e}.src as x{e}" for e in range(1, length + 1)), f"r{length}.dst as x{length + 1}", *(f"{n}.deg as {n}" for n in names)])
    joins = "".join(f" join succ r{e} on r{e - 1}.dst = r{e}.src" for e in range(2, length + 1))
    for n in names:
        at = int(n[1:])
        node = f"r{at}.src" if at <= length else f"r{length}.dst"
        joins += f" join {n[0]} {n} on {n}.node = {node}"
    for n in names:
        where = where.replace(n, f"{n}.deg")
    return f"with {SUCC_SQL} select {columns} from succ r1{joins} where {where}"


W1_EXTRA = {1: ("o1",), 3: ("i4",)}
W3_EXTRA = {1: ("o1",), 2: ("o3",), 3: ("i4",)}
W4_EXTRA = {1: ("o1",), 3: ("o3", "i4"), 5: ("i6",)}
W5_EXTRA = {1: ("o1",), 2: ("o2",), 3: ("i4",), 4: ("i5",)}
W11_EXTRA = {1: ("o1",), 3: ("o4",), 4: ("i5",)}


def w1(spark, sf_dir, k=5, returned_only=True) -> CompQuery:
    return path(spark, sf_dir, 3, W1_EXTRA, returned_only).cmp(f"o1 + {k}", "<=", "i4")


def w2(spark, sf_dir, k=0, returned_only=True) -> CompQuery:
    """Two transitive triangles joined by a handle of two edges, product of out-degrees of the left, and k, not above that of the right."""
    edges = stage(succ(spark, sf_dir, returned_only), "edges")
    out = degrees(edges, "src")
    t = triangles(edges)
    for n in ("x1", "x2", "x3"):
        t = t.join(out.select(F.col("node").alias(n), F.col("deg").alias("d" + n)), n)
    t = stage(t.select("x1", "x2", "x3", F.expr("dx1 * dx2 * dx3").alias("w")), "triangles")
    q = query().rel("left", t, {"x1": "x1", "x2": "x2", "x3": "x3", "wl": "w"}).rel("h1", edges, {"x3": "src", "m": "dst"})
    return q.rel("h2", edges, {"m": "src", "y1": "dst"}).rel("right", t, {"y1": "x1", "y2": "x2", "y3": "x3", "wr": "w"}).cmp(f"wl + {k}" if k else "wl", "<=", "wr")


def w3(spark, sf_dir, k=5, returned_only=True) -> CompQuery:
    return path(spark, sf_dir, 3, W3_EXTRA, returned_only).cmp(f"o1 + {k}", "<=", "i4").cmp("o1 + 2", "<=", "o3")


def w4(spark, sf_dir, returned_only=True) -> CompQuery:
    return path(spark, sf_dir, 5, W4_EXTRA, returned_only).cmp("o1 + 6", "<=", "i4").cmp("o3 + 6", "<=", "i6")


def w5(spark, sf_dir, returned_only=True) -> CompQuery:
    return path(spark, sf_dir, 4, W5_EXTRA, returned_only).cmp("o1 + 6", "<=", "i4").cmp("o2 + 6", "<=", "i5")


def w6(spark, sf_dir) -> CompQuery:
    e = table(spark, sf_dir, "events")

    def side(kind, p):
        return e.where(F.col("event_type") == kind), {"user_id": "user_id", p + "id": "event_id", p + "ts": "ts", p + "value": "value"}

    q = query().rel("a", *side("view", "a")).rel("b", *side("purchase", "b"))
    return q.cmp("ats", "<", "bts").cmp("bts", "<=", "ats + interval 2 days").cmp("2 * avalue", "<=", "bvalue")


def star(spark, sf_dir, *names: str) -> CompQuery:
    """Relations of the order star by name, under shared key variables."""
    mapping = {
        "orders": ({"ok": "o_orderkey", "ck": "o_custkey", "total": "o_totalprice", "priority": "o_orderpriority"}, ("ok",)),
        "lineitem": ({"ok": "l_orderkey", "pk": "l_partkey", "sk": "l_suppkey", "line": "l_linenumber"}, ()),
        "customer": ({"ck": "c_custkey", "cn": "c_nationkey", "cbal": "c_acctbal"}, ("ck",)),
        "supplier": ({"sk": "s_suppkey", "sn": "s_nationkey", "sbal": "s_acctbal"}, ("sk",)),
        "part": ({"pk": "p_partkey", "size": "p_size", "price": "p_retailprice"}, ("pk",)),
        "nation": ({"cn": "n_nationkey", "nation": "n_name"}, ("cn",)),
    }
    q = query()
    for n in names:
        q = q.rel(n, table(spark, sf_dir, n), mapping[n][0], mapping[n][1])
    return q


STAR_COLUMNS = {
    "orders": "o_orderkey as ok, o_custkey as ck, o_totalprice as total, o_orderpriority as priority",
    "lineitem": "l_partkey as pk, l_suppkey as sk, l_linenumber as line",
    "customer": "c_nationkey as cn, c_acctbal as cbal",
    "supplier": "s_nationkey as sn, s_acctbal as sbal",
    "part": "p_size as size, p_retailprice as price",
}
STAR_JOINS = {
    "lineitem": "join lineitem on l_orderkey = o_orderkey",
    "customer": "join customer on c_custkey = o_custkey",
    "supplier": "join supplier on s_suppkey = l_suppkey",
    "part": "join part on p_partkey = l_partkey",
    "nation": "join nation on n_nationkey = c_nationkey",
}


def star_sql(names: tuple[str, ...], where: str, select: str | None = None) -> str:
    columns = select or ", ".join(STAR_COLUMNS[n] for n in ("orders", *names) if n in STAR_COLUMNS)
    return f"select {columns} from orders {' '.join(STAR_JOINS[n] for n in names)} where {where}"


def w7(spark, sf_dir) -> CompQuery:
    return star(spark, sf_dir, "supplier", "lineitem", "orders", "customer", "part").cmp("sbal", ">=", "cbal + 4000").cmp("total", "<=", "20 * price")


def w8(spark, sf_dir) -> CompQuery:
    return star(spark, sf_dir, "supplier", "lineitem", "orders", "customer", "nation").cmp("sbal", ">=", "cbal + 2000")


def _handoffs(spark, sf_dir) -> CompQuery:
    h, q = stage(handoff(spark, sf_dir), "handoff"), query()
    for k in (1, 2, 3):
        q = q.rel(f"h{k}", h, {f"p{k}": "p1", f"p{k + 1}": "p2", f"t{k}": "t", f"v{k}": "v"})
    return q


def w9(spark, sf_dir) -> CompQuery:
    return _handoffs(spark, sf_dir).where("h1", "v1 >= 200").where("h3", "v3 >= 200").cmp("t1 + interval 28 days", "<=", "t2")


def w9l(spark, sf_dir) -> CompQuery:
    return _handoffs(spark, sf_dir).where("h1", "v1 >= 100").where("h2", "v2 >= 100").where("h3", "v3 >= 200").cmp("t1 + interval 28 days", "<=", "t3")


def handoff_sql(where: str) -> str:
    columns = ", ".join(f"h{k}.p1 as p{k}, h{k}.t as t{k}, h{k}.v as v{k}" for k in (1, 2, 3))
    return f"with {HANDOFF_SQL} select {columns}, h3.p2 as p4 from h h1 join h h2 on h1.p2 = h2.p1 join h h3 on h2.p2 = h3.p1 where {where}"


def w10(spark, sf_dir) -> CompQuery:
    q = star(spark, sf_dir, "lineitem", "orders", "part", "supplier")
    return q.cmp("total / 100", "<=", "price").cmp("200 * size", "<=", "sbal").cmp("50 * sbal", "<=", "total")


def w11(spark, sf_dir, returned_only=True) -> CompQuery:
    return path(spark, sf_dir, 4, W11_EXTRA, returned_only).cmp("o1 + 3", "<=", "o4").cmp("o1", ">=", "i5 + 3")


def w11_heavy_light(spark, sf_dir, threshold: int | None = 6) -> tuple[CompQuery, CompQuery]:
    """Rows of the second edge by the frequency of x2: heavy ones join forward, light ones backward."""
    return heavy_light(w11(spark, sf_dir), "r2", "x2", (("r1",), ("r2", "r3"), ("r4",)), (("r1", "r2"), ("r3",), ("r4",)), threshold)


def w12(spark, sf_dir, returned_only=True) -> CompQuery:
    """The projected form, with the projection of a bag as an extra relation."""
    return auxiliary(bag(w11(spark, sf_dir, returned_only), ("r2", "r3")), "r2+r3", ("x2", "x4"), "u").select("x2", "x4")


def w13(spark, sf_dir) -> CompQuery:
    o, c = table(spark, sf_dir, "orders"), table(spark, sf_dir, "customer")

    def pair(p):
        return (o, {p + "c": "o_custkey", p + "o": "o_orderkey", p + "price": "o_totalprice"}), (c, {p + "c": "c_custkey", "nation": "c_nationkey"}, (p + "c",))

    (a, ca), (b, cb) = pair("a"), pair("b")
    return query().rel("a", *a).rel("ca", *ca).rel("cb", *cb).rel("b", *b).cmp("aprice", ">=", "300 * bprice")


def w14a(spark, sf_dir) -> CompQuery:
    return star(spark, sf_dir, "customer", "orders", "lineitem", "supplier").cmp("sn", "<>", "cn")


def w14(spark, sf_dir) -> CompQuery:
    return w14a(spark, sf_dir).cmp("sbal", ">=", "cbal + 6000")


def w15(spark, sf_dir, returned_only=True) -> CompQuery:
    """A path whose ends are forced to be equal by two comparisons through an identity relation: the directed triangle."""
    edges = stage(succ(spark, sf_dir, returned_only), "edges")
    q = query()
    for k in (1, 2, 3):
        q = q.rel(f"r{k}", edges, {f"x{k}": "src", f"x{k + 1}": "dst"})
    same = edges.select("src").unionAll(edges.select("dst")).distinct()
    return q.rel("r4", same, {"x4": "src", "x5": "src"}).cmp("x1", "<=", "x4").cmp("x1", ">=", "x5")


def w16(spark, sf_dir) -> CompQuery:
    e = table(spark, sf_dir, "events")
    q = query()
    for p in "ab":
        q = q.rel(p, e, {"user_id": "user_id", p + "id": "event_id", p + "ts": "ts", p + "value": "value", p + "type": "event_type"})
    return q.cmp("ats", "<", "bts").cmp("bts", "<=", "ats + interval 1 day").cmp("3 * avalue", "<=", "bvalue").cmp("atype", "<", "btype")


def wex31(spark, sf_dir) -> CompQuery:
    """Five relations, a side that is a product and one that is a least, a projected head."""
    lines, part = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "part")
    most = lines.groupBy("l_suppkey", "l_partkey").agg(F.max("l_quantity").alias("most"))
    q = query().rel("r1", table(spark, sf_dir, "supplier"), {"x1": "s_acctbal", "x2": "s_suppkey"}, ["x2"]).rel("r2", most, {"x2": "l_suppkey", "x3": "l_partkey", "x7": "most"}, ["x2", "x3"])
    q = q.rel("r3", lines, {"x2": "l_suppkey", "x3": "l_partkey", "x4": "l_linenumber", "x5": "l_orderkey"}).rel("r4", part, {"x3": "p_partkey", "x6": "p_size"}, ["x3"]).rel("r5", part, {"x3": "p_partkey", "x8": "p_retailprice"}, ["x3"])
    return q.cmp("x1 - x2", "<=", "x3 * x4 + 2").cmp("least(2 * x2, x7)", "<=", "x6").cmp("x2", "<=", "x8").select("x1", "x2", "x3", "x4", "x7")


def keyless(spark, sf_dir) -> CompQuery:
    """Relations that share nothing but a comparison."""
    q = query().rel("a", table(spark, sf_dir, "customer"), {"ck": "c_custkey", "cbal": "c_acctbal"}).rel("b", table(spark, sf_dir, "supplier"), {"sk": "s_suppkey", "sbal": "s_acctbal"})
    return q.cmp("cbal + 9000", "<=", "sbal")


BUILDERS = {"wex31": wex31, "keyless": keyless, "w1": w1, "w2": w2, "w3": w3, "w4": w4, "w5": w5, "w6": w6, "w7": w7, "w9": w9, "w9l": w9l, "w10": w10, "w11": w11, "w12": w12, "w13": w13, "w14": w14, "w14a": w14a, "w15": w15, "w16": w16}

TRI_SQL = """tri as (select a.src as x1, a.dst as x2, b.dst as x3, ox.deg * oy.deg * oz.deg as w from succ a join succ b on a.dst = b.src
  join succ c on c.src = a.src and c.dst = b.dst join o ox on ox.node = a.src join o oy on oy.node = a.dst join o oz on oz.node = b.dst)"""
W6_SQL = "select a.user_id, a.event_id as aid, a.ts as ats, a.value as avalue, b.event_id as bid, b.ts as bts, b.value as bvalue from events a join events b on a.user_id = b.user_id where "
COL = ("customer", "lineitem", "supplier")
SQL = {
    "wex31": "select distinct s_acctbal as x1, s_suppkey as x2, r.l_partkey as x3, r.l_linenumber as x4, m.most as x7 from supplier join lineitem r on r.l_suppkey = s_suppkey join (select l_suppkey, l_partkey, max(l_quantity) as most from lineitem group by l_suppkey, l_partkey) m on m.l_suppkey = r.l_suppkey and m.l_partkey = r.l_partkey join part on p_partkey = r.l_partkey where s_acctbal - s_suppkey <= r.l_partkey * r.l_linenumber + 2 and least(2 * s_suppkey, m.most) <= p_size and s_suppkey <= p_retailprice",
    "keyless": "select c_custkey as ck, c_acctbal as cbal, s_suppkey as sk, s_acctbal as sbal from customer, supplier where c_acctbal + 9000 <= s_acctbal",
    "w2": f"with {SUCC_SQL}, {TRI_SQL} select l.x1, l.x2, l.x3, l.w as wl, h1.dst as m, r.x1 as y1, r.x2 as y2, r.x3 as y3, r.w as wr from tri l join succ h1 on h1.src = l.x3 join succ h2 on h2.src = h1.dst join tri r on r.x1 = h2.dst where l.w <= r.w",
    "w4": path_sql(5, W4_EXTRA, "o1 + 6 <= i4 and o3 + 6 <= i6"),
    "w5": path_sql(4, W5_EXTRA, "o1 + 6 <= i4 and o2 + 6 <= i5"),
    "w5p": path_sql(4, W5_EXTRA, "o1 + 6 <= i4 and o2 + 6 <= i5", "distinct r1.src as x1, r2.src as x2"),
    "w6": W6_SQL + "a.event_type = 'view' and b.event_type = 'purchase' and a.ts < b.ts and b.ts <= a.ts + interval 2 day and 2 * a.value <= b.value",
    "w7": star_sql(("lineitem", "customer", "supplier", "part"), "s_acctbal >= c_acctbal + 4000 and o_totalprice <= 20 * p_retailprice"),
    "w8": star_sql(("lineitem", "customer", "supplier", "nation"), "s_acctbal >= c_acctbal + 2000", "n_name as nation, o_orderpriority as priority, count(*) as n") + " group by n_name, o_orderpriority",
    "w9": handoff_sql("h1.v >= 200 and h3.v >= 200 and h1.t + interval 28 day <= h2.t"),
    "w9l": handoff_sql("h1.v >= 100 and h2.v >= 100 and h3.v >= 200 and h1.t + interval 28 day <= h3.t"),
    "w10": star_sql(("lineitem", "part", "supplier"), "o_totalprice / 100 <= p_retailprice and 200 * p_size <= s_acctbal and 50 * s_acctbal <= o_totalprice"),
    "w11": path_sql(4, W11_EXTRA, "o1 + 3 <= o4 and o1 >= i5 + 3"),
    "w12": path_sql(4, W11_EXTRA, "o1 + 3 <= o4 and o1 >= i5 + 3", "distinct r2.src as x2, r4.src as x4"),
    "w13": "select a.o_custkey as ac, a.o_orderkey as ao, a.o_totalprice as aprice, ca.c_nationkey as nation, b.o_custkey as bc, b.o_orderkey as bo, b.o_totalprice as bprice from orders a join customer ca on a.o_custkey = ca.c_custkey join customer cb on ca.c_nationkey = cb.c_nationkey join orders b on b.o_custkey = cb.c_custkey where a.o_totalprice >= 300 * b.o_totalprice",
    "w14": star_sql(COL, "s_nationkey <> c_nationkey and s_acctbal >= c_acctbal + 6000"),
    "w14a": star_sql(COL, "s_nationkey <> c_nationkey"),
    "w15": f"with {SUCC_SQL} select a.src as x1, a.dst as x2, b.dst as x3, c.dst as x4, c.dst as x5 from succ a join succ b on a.dst = b.src join succ c on b.dst = c.src and c.dst = a.src",
    "w16": W6_SQL.replace(" from", ", a.event_type as atype, b.event_type as btype from") + "a.ts < b.ts and b.ts <= a.ts + interval 1 day and 3 * a.value <= b.value and a.event_type < b.event_type",
}
for _k in (0, 3, 5, 7):
    SQL["w1" if _k == 5 else f"w1_k{_k}"] = path_sql(3, W1_EXTRA, f"o1 + {_k} <= i4")
    SQL["w3" if _k == 5 else f"w3_k{_k}"] = path_sql(3, W3_EXTRA, f"o1 + {_k} <= i4 and o1 + 2 <= o3")
SQL["w11_heavy_light"] = SQL["w11"]
SQL |= {f"w1_{_n}": SQL["w1"] for _n in ("late_filter", "pushed_down", "semijoin_reduced", "decomposed")}
SQL |= {f"w6_{_n}": SQL["w6"] for _n in ("block", "short_only")} | {"w16_block": SQL["w16"]}
SQL |= {f"{_n}_reduced": SQL[_n] for _n in BUILDERS}


def over_all(sql: str) -> str:
    """The same over the lines of every return flag."""
    return sql.replace(" where l_returnflag = 'R'", "")


#: Sweeps of k over the whole edge table, and of W2 over both.
ALL_K, W2_K, W2_ALL_K = (0, 8, 16, 24), (8, 64), (0, 4000, 16000)
for _k in ALL_K:
    SQL[f"w1_all_k{_k}"] = over_all(path_sql(3, W1_EXTRA, f"o1 + {_k} <= i4"))
    SQL[f"w3_all_k{_k}"] = over_all(path_sql(3, W3_EXTRA, f"o1 + {_k} <= i4 and o1 + 2 <= o3"))
for _k in W2_K:
    SQL[f"w2_k{_k}"] = SQL["w2"].replace("l.w <= r.w", f"l.w + {_k} <= r.w")
for _k in W2_ALL_K:
    SQL[f"w2_all_k{_k}"] = over_all(SQL["w2"].replace("l.w <= r.w", f"l.w + {_k} <= r.w"))
SQL["w15_all"] = over_all(SQL["w15"])


def queries() -> dict:
    found = {n: (lambda spark, sf, b=b: evaluate(b(spark, sf))) for n, b in BUILDERS.items()}
    for k in (0, 3, 7):
        found[f"w1_k{k}"] = lambda spark, sf, k=k: evaluate(w1(spark, sf, k))
        found[f"w3_k{k}"] = lambda spark, sf, k=k: evaluate(w3(spark, sf, k))
    for k in ALL_K:
        found[f"w1_all_k{k}"] = lambda spark, sf, k=k: evaluate(w1(spark, sf, k, returned_only=False))
        found[f"w3_all_k{k}"] = lambda spark, sf, k=k: evaluate(w3(spark, sf, k, returned_only=False))
    for k in W2_K:
        found[f"w2_k{k}"] = lambda spark, sf, k=k: evaluate(w2(spark, sf, k))
    for k in W2_ALL_K:
        found[f"w2_all_k{k}"] = lambda spark, sf, k=k: evaluate(w2(spark, sf, k, returned_only=False))
    found["w15_all"] = lambda spark, sf: evaluate(w15(spark, sf, returned_only=False))
    found["w5p"] = lambda spark, sf: evaluate(w5(spark, sf).select("x1", "x2"))
    found["w8"] = lambda spark, sf: aggregate(w8(spark, sf), ["nation", "priority"], [F.count(F.lit(1)).alias("n")])
    found["w11_heavy_light"] = lambda spark, sf: evaluate_disjoint(list(w11_heavy_light(spark, sf)), "reduced")
    # the removals themselves, where auto may list the plain join; and the methods compared with
    for n, b in BUILDERS.items():
        found[f"{n}_reduced"] = lambda spark, sf, b=b: evaluate(b(spark, sf), "reduced")
    found["w6_block"] = lambda spark, sf: evaluate(w6(spark, sf), "block")
    found["w16_block"] = lambda spark, sf: evaluate(w16(spark, sf), "block")
    for n, f in (("late_filter", late_filter), ("pushed_down", pushed_down), ("semijoin_reduced", semijoin_reduced), ("decomposed", decomposed)):
        found[f"w1_{n}"] = lambda spark, sf, f=f: f(w1(spark, sf))
    found["w6_short_only"] = lambda spark, sf: short_only(w6(spark, sf))
    return found


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
