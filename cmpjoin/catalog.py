"""Every query of the library by name, outside the training-data operators: the workloads, and the ordinary operators around them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import around, streaming, workloads
from .engine import count_by
from .operators.ranges import asof_join, interval_join
from .plans.baselines import short_pair
from .sources import scan, table
from .sqlfront import run_sql


def scan_pruned(spark, sf_dir) -> DataFrame:
    return scan(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_quantity"], "l_shipdate >= timestamp '1995-01-01' and l_shipdate < timestamp '1996-01-01'")


def semi_orders(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "customer").join(table(spark, sf_dir, "orders"), F.expr("c_custkey = o_custkey"), "left_semi").select("c_custkey", "c_name")


def anti_orders(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "customer").join(table(spark, sf_dir, "orders"), F.expr("c_custkey = o_custkey"), "left_anti").select("c_custkey", "c_name")


def outer_orders(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "customer").join(table(spark, sf_dir, "orders"), F.expr("c_custkey = o_custkey"), "left").select("c_custkey", "o_orderkey")


def _events(spark, sf_dir, kind: str, prefix: str) -> DataFrame:
    return table(spark, sf_dir, "events").where(F.col("event_type") == kind).select("user_id", F.col("event_id").alias(prefix + "id"), F.col("ts").alias(prefix + "ts"))


def asof_views(spark, sf_dir) -> DataFrame:
    found = asof_join(_events(spark, sf_dir, "purchase", "b"), _events(spark, sf_dir, "view", "a"), ["user_id"], "bts", "ats")
    return found.select("user_id", "bid", "last_ats")


def interval_views(spark, sf_dir) -> DataFrame:
    views = _events(spark, sf_dir, "view", "a").withColumn("until", F.expr("ats + interval 2 days"))
    return interval_join(views, _events(spark, sf_dir, "purchase", "b"), ["user_id"], "bts", "ats", "until", strict_low=True).select("user_id", "aid", "bid")


def flags(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.max("l_quantity").alias("most"), F.countDistinct("l_suppkey").alias("suppliers"))


def rolled_up(spark, sf_dir) -> DataFrame:
    joined = table(spark, sf_dir, "orders").join(table(spark, sf_dir, "customer"), F.expr("c_custkey = o_custkey"))
    return joined.rollup("c_nationkey", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


def top_orders(spark, sf_dir) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(spark, sf_dir, "orders").withColumn("place", F.row_number().over(w)).where("place <= 3").select("o_custkey", "o_orderkey", "place")


def event_gaps(spark, sf_dir) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, sf_dir, "events").select("user_id", "event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"))


def shared_nations(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("nation")).intersect(table(spark, sf_dir, "supplier").select("s_nationkey"))


def props(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k"))


def full_outer(spark, sf_dir) -> DataFrame:
    c, s = table(spark, sf_dir, "customer"), table(spark, sf_dir, "supplier")
    return c.join(s, F.expr("c_custkey = s_suppkey and c_nationkey = s_nationkey"), "full").select("c_custkey", "s_suppkey")


def theta_regions(spark, sf_dir) -> DataFrame:
    """Nested loops over two tables of fixed size, the only place for them."""
    return table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.expr("n_regionkey < r_regionkey")).select("n_nationkey", "r_regionkey")


def filtered_parts(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "part").where("p_size between 5 and 20 and p_size not in (7, 9) and (p_retailprice > 950 or p_retailprice is null)").select("p_partkey", F.expr("p_size * 2").alias("twice"))


def cubed(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("bigint").alias("level"))


def pivoted(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))).na.fill(0)


def ranked(spark, sf_dir) -> DataFrame:
    w = Window.partitionBy("p_size").orderBy("p_retailprice")
    return table(spark, sf_dir, "part").select("p_partkey", F.rank().over(w).alias("place"), F.dense_rank().over(w).alias("dense"))


def running_most(spark, sf_dir) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return table(spark, sf_dir, "events").select("event_id", F.max("value").over(w).alias("most"), F.count(F.lit(1)).over(w).alias("n"))


def except_nations(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("key")).exceptAll(table(spark, sf_dir, "supplier").select("s_suppkey"))


def both_keys(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("nation")).union(table(spark, sf_dir, "supplier").select("s_nationkey"))


def last_orders(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(20)


def dear_orders(spark, sf_dir) -> DataFrame:
    """Semi-join with a comparison, by the reduction's helper: customers with an order above 40 times their balance."""
    most = table(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.max("o_totalprice").alias("h"))
    return table(spark, sf_dir, "customer").join(most, "c_custkey").where("40 * c_acctbal < h").select("c_custkey")


def typed_counts(spark, sf_dir) -> DataFrame:
    """Arrays, maps and strings: events of a user by type."""
    per = table(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("k")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "k"))).alias("m"))
    return per.select("user_id", F.coalesce(F.element_at("m", "view"), F.lit(0)).alias("views"), F.concat_ws("+", F.sort_array(F.map_keys("m"))).alias("kinds"))


def months(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "events").groupBy(F.date_format(F.date_trunc("month", "ts"), "yyyy-MM").alias("month")).agg(F.count(F.lit(1)).alias("n"), F.countDistinct("user_id").alias("users"))


def _stream(spark, sf_dir, kind: str | None = None, late: str = "1000 days") -> DataFrame:
    s = streaming.replay(spark, f"{sf_dir}/events.parquet", "ts", late)
    return s if kind is None else s.where(F.col("event_type") == kind)


def stream_hours(spark, sf_dir) -> DataFrame:
    aggs = [F.count(F.lit(1)).alias("n"), F.max("value").alias("most")]
    return streaming.run_available(streaming.tumbling(_stream(spark, sf_dir), "ts", "1 hour", ["event_type"], aggs), "complete").withColumn("since", F.col("since").cast("timestamp_ntz"))


def stream_least(spark, sf_dir) -> DataFrame:
    return streaming.run_available(streaming.running_extremum(_stream(spark, sf_dir), ["user_id"], "value", "min"), "complete")


def stream_once(spark, sf_dir) -> DataFrame:
    return streaming.run_available(streaming.once(_stream(spark, sf_dir), ["event_id"]).select("event_id"))


def stream_matched(spark, sf_dir) -> DataFrame:
    """The short comparisons of w6 over two streams."""

    def side(kind, p):
        return _stream(spark, sf_dir, kind).select(F.col("user_id").alias(p + "user"), F.col("event_id").alias(p + "id"), F.col("ts").alias(p + "ts"), F.col("value").alias(p + "value"))

    condition = "auser = buser and ats < bts and bts <= ats + interval 2 days and 2 * avalue <= bvalue"
    return streaming.run_available(streaming.matched(side("view", "a"), side("purchase", "b"), condition).select("aid", "bid"))


def stream_helped(spark, sf_dir) -> DataFrame:
    """Purchases as a stream against the least view value of their user."""
    least = table(spark, sf_dir, "events").where("event_type = 'view'").groupBy("user_id").agg(F.min("value").alias("h"))
    return streaming.run_available(streaming.against_helper(_stream(spark, sf_dir, "purchase"), least, ["user_id"], "2 * h <= value").select("event_id"))


SQL_W7 = """select o.o_orderkey as ok, l.l_linenumber as line, c.c_acctbal as cbal, s.s_acctbal as sbal from supplier s, lineitem l, orders o, customer c, part p
where s.s_suppkey = l.l_suppkey and l.l_orderkey = o.o_orderkey and o.o_custkey = c.c_custkey and p.p_partkey = l.l_partkey
and s.s_acctbal >= c.c_acctbal + 4000 and o.o_totalprice <= 20 * p.p_retailprice and p.p_size between 1 and 40"""
SQL_DISTINCT = "select distinct c.c_nationkey as nation from customer c, orders o where c.c_custkey = o.o_custkey and o.o_totalprice >= 60 * c.c_acctbal and c.c_acctbal > 0"


def _run_sql(text):
    names = ("supplier", "lineitem", "orders", "customer", "part")
    return lambda spark, sf_dir: run_sql({n: table(spark, sf_dir, n) for n in names}, text)


def _short_pair(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    a = e.where("event_type = 'view'").selectExpr("user_id", "event_id as aid", "ts as ats")
    return a, e.where("event_type = 'purchase'").selectExpr("user_id", "event_id as bid", "ts as bts")


PUSHED = {
    "sql_w7": _run_sql(SQL_W7),
    "sql_distinct": _run_sql(SQL_DISTINCT),
    "w6_count": lambda spark, sf_dir: count_by(workloads.w6(spark, sf_dir), ["user_id"]),
    "w16_count": lambda spark, sf_dir: count_by(workloads.w16(spark, sf_dir), ["user_id"]),
    "w14a_count": lambda spark, sf_dir: count_by(workloads.w14a(spark, sf_dir), ["cn"]),
    "w6_sum": lambda spark, sf_dir: count_by(workloads.w6(spark, sf_dir), ["user_id"], "total", value="bid"),
    "short_pair": lambda spark, sf_dir: short_pair(*_short_pair(spark, sf_dir), ["user_id"], "ats", "bts", strict=True),
}
PUSHED_SQL = {
    "sql_w7": SQL_W7,
    "sql_distinct": SQL_DISTINCT,
    "w6_count": f"select user_id, count(*) as n from ({workloads.SQL['w6']}) group by user_id",
    "w16_count": f"select user_id, count(*) as n from ({workloads.SQL['w16']}) group by user_id",
    "w6_sum": f"select user_id, cast(sum(bid) as bigint) as total from ({workloads.SQL['w6']}) group by user_id",
    "short_pair": "select a.user_id, a.event_id as aid, a.ts as ats, b.event_id as bid, b.ts as bts from events a join events b on a.user_id = b.user_id and a.ts < b.ts where a.event_type = 'view' and b.event_type = 'purchase'",
    "w14a_count": f"select cn, count(*) as n from ({workloads.SQL['w14a']}) group by cn",
}
STREAMS = (stream_hours, stream_least, stream_once, stream_matched, stream_helped)
MORE = (full_outer, theta_regions, filtered_parts, cubed, pivoted, ranked, running_most, except_nations, both_keys, last_orders, dear_orders, typed_counts, months)
OPERATORS = {f.__name__: f for f in (scan_pruned, semi_orders, anti_orders, outer_orders, asof_views, interval_views, flags, rolled_up, top_orders, event_gaps, shared_nations, props, *MORE, *STREAMS)}
SQL = {
    "scan_pruned": "select l_orderkey, l_partkey, l_quantity from lineitem where l_shipdate >= timestamp '1995-01-01' and l_shipdate < timestamp '1996-01-01'",
    "semi_orders": "select c_custkey, c_name from customer where c_custkey in (select o_custkey from orders)",
    "anti_orders": "select c_custkey, c_name from customer where not exists (select 1 from orders where o_custkey = c_custkey)",
    "outer_orders": "select c_custkey, o_orderkey from customer left join orders on c_custkey = o_custkey",
    "asof_views": "select b.user_id, b.event_id as bid, (select max(a.ts) from events a where a.event_type = 'view' and a.user_id = b.user_id and a.ts <= b.ts) as last_ats from events b where b.event_type = 'purchase'",
    "interval_views": "select a.user_id, a.event_id as aid, b.event_id as bid from events a join events b on a.user_id = b.user_id where a.event_type = 'view' and b.event_type = 'purchase' and a.ts < b.ts and b.ts <= a.ts + interval 2 day",
    "flags": "select l_returnflag, l_linestatus, count(*) as n, max(l_quantity) as most, count(distinct l_suppkey) as suppliers from lineitem group by l_returnflag, l_linestatus",
    "rolled_up": "select c_nationkey, o_orderpriority, count(*) as n from orders join customer on c_custkey = o_custkey group by rollup (c_nationkey, o_orderpriority)",
    "top_orders": "select * from (select o_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as place from orders) where place <= 3",
    "event_gaps": "select user_id, event_id, lag(event_id) over w as before, lead(event_id) over w as after from events window w as (partition by user_id order by ts, event_id)",
    "shared_nations": "select c_nationkey as nation from customer intersect select s_nationkey from supplier",
    "props": "select event_id, cast(json_extract_string(props, '$.k') as bigint) as k from events",
}
SQL |= {
    "full_outer": "select c_custkey, s_suppkey from customer full join supplier on c_custkey = s_suppkey and c_nationkey = s_nationkey",
    "theta_regions": "select n_nationkey, r_regionkey from nation join region on n_regionkey < r_regionkey",
    "filtered_parts": "select p_partkey, p_size * 2 as twice from part where p_size between 5 and 20 and p_size not in (7, 9) and (p_retailprice > 950 or p_retailprice is null)",
    "cubed": "select l_returnflag, l_linestatus, count(*) as n, cast(grouping_id(l_returnflag, l_linestatus) as bigint) as level from lineitem group by cube (l_returnflag, l_linestatus)",
    "pivoted": 'select l_linestatus, count(*) filter (l_returnflag = \'A\') as "A", count(*) filter (l_returnflag = \'N\') as "N", count(*) filter (l_returnflag = \'R\') as "R" from lineitem group by l_linestatus',
    "ranked": "select p_partkey, rank() over w as place, dense_rank() over w as dense from part window w as (partition by p_size order by p_retailprice)",
    "running_most": "select event_id, max(value) over w as most, count(*) over w as n from events window w as (partition by user_id order by ts, event_id rows unbounded preceding)",
    "except_nations": "select c_custkey as key from customer except all select s_suppkey from supplier",
    "both_keys": "select c_nationkey as nation from customer union all select s_nationkey from supplier",
    "last_orders": "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20 offset 5",
    "dear_orders": "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 40 * c_acctbal)",
    "typed_counts": "select user_id, count(*) filter (event_type = 'view') as views, string_agg(distinct event_type, '+' order by event_type) as kinds from events group by user_id",
    "months": "select strftime(ts, '%Y-%m') as month, count(*) as n, count(distinct user_id) as users from events group by 1",
    "stream_hours": "select date_trunc('hour', ts) as since, event_type, count(*) as n, max(value) as most from events group by 1, 2",
    "stream_least": "select user_id, min(value) as min from events group by user_id",
    "stream_once": "select distinct event_id from events",
    "stream_matched": f"select aid, bid from ({workloads.SQL['w6']})",
    "stream_helped": "select event_id from events e join (select user_id, min(value) as h from events where event_type = 'view' group by user_id) v on e.user_id = v.user_id where event_type = 'purchase' and 2 * h <= value",
}


def queries() -> dict:
    return workloads.queries() | OPERATORS | PUSHED | around.QUERIES


def oracle_sql() -> dict[str, str]:
    return workloads.oracle_sql() | SQL | PUSHED_SQL | around.SQL
