"""More of the ordinary operators around the methods, each as a query with its SQL: join strategies, formats, windows, functions of every kind, user functions, late streams."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import functions, streaming, workloads
from .engine import count_by, evaluate
from .model import query
from .operators.ranges import Condition, cmp_anti, cmp_semi, range_join
from .sources import equi_join, register, scan_as, table, write
from .storage import fresh_path


def strategies(spark, sf_dir) -> DataFrame:
    """Orders of each market segment, by every join strategy."""
    o = table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("key"))
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("key"), "c_mktsegment")
    each = [equi_join(o, c, ["key"], s).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")).withColumn("strategy", F.lit(s)) for s in ("merge", "shuffle_hash", "broadcast")]
    return each[0].unionByName(each[1]).unionByName(each[2])


def right_outer(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "orders").join(table(spark, sf_dir, "customer"), F.expr("c_custkey = o_custkey"), "right").select("c_custkey", "o_orderkey")


def formats(spark, sf_dir) -> DataFrame:
    """A table written and read in other formats."""
    nation = table(spark, sf_dir, "nation").select("n_nationkey", "n_name")
    out = []
    for fmt in ("csv", "json", "orc"):
        at = fresh_path(spark, fmt)
        write(nation, at, fmt=fmt)
        out.append(scan_as(spark, fmt, at, "n_nationkey int, n_name string").withColumn("fmt", F.lit(fmt)))
    return out[0].unionByName(out[1]).unionByName(out[2])


def partitioned(spark, sf_dir) -> DataFrame:
    """Orders written by status and read back with the other statuses pruned, through a named view."""
    at = fresh_path(spark, "orders")
    write(table(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus"), at, ["o_orderstatus"])
    view = register(spark.read.schema("o_orderkey bigint, o_orderstatus string").parquet(at), "orders_by_status")
    return view.where("o_orderstatus = 'F'").select("o_orderkey")


def price_bands(spark, sf_dir) -> DataFrame:
    """Range join without a key: parts whose price is within 2 of a supplier's balance."""
    s = table(spark, sf_dir, "supplier").selectExpr("s_suppkey", "s_acctbal - 2 as low", "s_acctbal + 2 as high")
    return range_join(s, table(spark, sf_dir, "part").select("p_partkey", "p_retailprice"), "p_retailprice", "low", "high", 4.0).select("s_suppkey", "p_partkey")


def _dear(spark, sf_dir):
    c = table(spark, sf_dir, "customer").selectExpr("c_custkey", "40 * c_acctbal as bound")
    return c, table(spark, sf_dir, "orders").selectExpr("o_custkey as c_custkey", "o_totalprice"), ["c_custkey"], Condition("o_totalprice", "bound", above=True, strict=True)


def dear_semi(spark, sf_dir) -> DataFrame:
    return cmp_semi(*_dear(spark, sf_dir)).select("c_custkey")


def dear_anti(spark, sf_dir) -> DataFrame:
    return cmp_anti(*_dear(spark, sf_dir)).select("c_custkey")


def near_counts(spark, sf_dir) -> DataFrame:
    """Whether the approximate number of parts of each supplier is within a quarter of the exact one."""
    per = table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts"), F.approx_count_distinct("l_partkey", 0.02).alias("about"))
    return per.select("l_suppkey", "parts", (F.abs(F.col("about") - F.col("parts")) <= F.col("parts") / 4).alias("near"))


def grouped_sets(spark, sf_dir) -> DataFrame:
    o = table(spark, sf_dir, "orders")
    return o.groupingSets([[F.col("o_orderstatus")], [F.col("o_orderpriority")], []], "o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


def tiles(spark, sf_dir) -> DataFrame:
    w = Window.partitionBy("p_size").orderBy("p_retailprice", "p_partkey")
    return table(spark, sf_dir, "part").select("p_partkey", F.ntile(4).over(w).alias("tile"), F.percent_rank().over(w).alias("share"))


def ends(spark, sf_dir) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    e = table(spark, sf_dir, "events")
    return e.select("event_id", F.first("event_id").over(w).alias("earliest"), F.last("event_id").over(w).alias("latest"), F.nth_value("event_id", 3).over(w).alias("third"))


def last_day(spark, sf_dir) -> DataFrame:
    """Events of the same user in the day up to each event: a frame by value."""
    w = Window.partitionBy("user_id").orderBy("at").rangeBetween(-86_400_000_000, 0)
    return table(spark, sf_dir, "events").withColumn("at", F.unix_micros(F.col("ts").cast("timestamp"))).select("event_id", F.count(F.lit(1)).over(w).alias("n"))


def missing_customers(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "customer").select("c_custkey").subtract(table(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT'").select("o_custkey"))


def common_nations(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("nation")).intersectAll(table(spark, sf_dir, "supplier").select("s_nationkey"))


def hosts(spark, sf_dir) -> DataFrame:
    host = F.lower(F.regexp_extract("url", "://([^/?#]*)", 1))
    return table(spark, sf_dir, "pages").select("page_id", host.alias("host"), F.length("url").cast("bigint").alias("len"), F.upper(F.substring("url", 1, 5)).alias("head"))


def shipping(spark, sf_dir) -> DataFrame:
    """Lines shipped more than 60 days after their order, by the quarter of the order."""
    joined = table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "orders"), F.expr("l_orderkey = o_orderkey")).where(F.datediff("l_shipdate", "o_orderdate") > 60)
    return joined.groupBy(F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("quarter")).agg(F.count(F.lit(1)).alias("n"), F.max(F.add_months("o_orderdate", 1)).alias("due"))


def maths(spark, sf_dir) -> DataFrame:
    p = table(spark, sf_dir, "part")
    return p.select("p_partkey", F.expr("least(p_retailprice, 1000 + p_size)").alias("low"), F.expr("greatest(p_size, 25)").alias("high"), F.expr("p_partkey % 7").alias("rest"), F.floor(F.expr("abs(p_retailprice - 1200)")).cast("bigint").alias("off"), F.pow("p_size", F.lit(2)).alias("square"))


def norms(spark, sf_dir) -> DataFrame:
    """Vectors of one label of which one has twice the fourth powers of the other: an array function as the side of a comparison."""
    power = "aggregate(embedding, 0D, (a, x) -> a + pow(cast(x as double), 4))"
    e = table(spark, sf_dir, "embeddings").select("vec_id", "label", F.expr(power).alias("s"))
    a, b = e.selectExpr("label", "vec_id as a", "s as sa"), e.selectExpr("label", "vec_id as b", "s as sb")
    return evaluate(query().rel("a", a).rel("b", b).cmp("2 * sa", "<=", "sb")).select("a", "b")


def arrays(spark, sf_dir) -> DataFrame:
    per = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.sort_array(F.collect_list("l_linenumber")).alias("lines"))
    return per.select("l_orderkey", F.explode(F.slice(F.filter("lines", lambda x: x % 2 == 1), 1, 2)).alias("line"))


def parsed(spark, sf_dir) -> DataFrame:
    k = F.from_json("props", "k bigint")["k"]
    return table(spark, sf_dir, "events").select("event_id", k.alias("k"), F.to_json(F.struct((k + 1).alias("k"))).alias("again"))


def user_side(spark, sf_dir) -> DataFrame:
    """w6's value comparison with a side that a vectorised user function computes."""
    root = functions.side_udf(np.sqrt)
    e = table(spark, sf_dir, "events")
    a = e.where("event_type = 'view'").select("user_id", F.col("event_id").alias("aid"), root(4 * F.col("value")).alias("ra"))
    b = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("bid"), root("value").alias("rb"))
    return evaluate(query().rel("a", a).rel("b", b).cmp("ra + 5", "<=", "rb")).select("aid", "bid")


def user_fold(spark, sf_dir) -> DataFrame:
    """A semigroup of our own: the greatest common divisor."""
    e = table(spark, sf_dir, "events").select("user_id", F.col("event_id").alias("v"))
    return functions.fold_by(e, ["user_id"], "v", np.gcd, "g")


def table_function(spark, sf_dir) -> DataFrame:
    functions.prefix_blocks(spark)
    table(spark, sf_dir, "events").groupBy("user_id").agg(F.count(F.lit(1)).alias("k")).createOrReplaceTempView("events_of_users")
    return spark.sql("select user_id, blk from events_of_users, lateral prefix_blocks(k, 16)")


def cogrouped(spark, sf_dir) -> DataFrame:
    e = table(spark, sf_dir, "events")
    a = e.where("event_type = 'view'").selectExpr("user_id", "event_id as aid", "2 * value as av")
    b = e.where("event_type = 'purchase'").selectExpr("user_id", "event_id as bid", "value as bv")
    return functions.cogroup_join(b, a, ["user_id"], Condition("av", "bv")).select("aid", "bid")


def features(spark, sf_dir) -> DataFrame:
    """Answers of w7 with a vector of two of their columns, and its places again as columns."""
    from pyspark.ml.functions import vector_to_array

    made = functions.to_features(evaluate(workloads.w7(spark, sf_dir)), ["cbal", "sbal"])
    v = vector_to_array("features")
    return made.select("ok", "line", v[0].alias("f0"), v[1].alias("f1"))


def _extremum(kind: str):
    return lambda spark, sf_dir: count_by(workloads.w6(spark, sf_dir), ["user_id"], "v", value="bid", kind=kind)


def _replayed(spark, sf_dir) -> DataFrame:
    return streaming.replay(spark, f"{sf_dir}/events.parquet", "ts", "1000 days")


def stream_sliding(spark, sf_dir) -> DataFrame:
    out = streaming.tumbling(_replayed(spark, sf_dir), "ts", "2 hours", ["event_type"], [F.count(F.lit(1)).alias("n")], "1 hour")
    return streaming.run_available(out, "complete").withColumn("since", F.col("since").cast("timestamp_ntz"))


def stream_sessions(spark, sf_dir) -> DataFrame:
    found = streaming.run_available(streaming.sessions(_replayed(spark, sf_dir), "ts", "6 hours", ["user_id"]), "complete")
    return found.withColumn("since", F.col("since").cast("timestamp_ntz")).withColumn("until", F.col("until").cast("timestamp_ntz"))


def stream_tallied(spark, sf_dir) -> DataFrame:
    return streaming.run_updates(streaming.tallied(_replayed(spark, sf_dir), "user_id", "value"), ["user_id"])


def stream_late(spark, sf_dir) -> DataFrame:
    """Every fifth event is delivered after all others, with a watermark of one day: hours that are over by then stay as they were, and hours that are not over at the end are not given."""
    e = table(spark, sf_dir, "events")
    done, _ = streaming.deliveries([e.where("event_id % 5 <> 0"), e.where("event_id % 5 = 0")], "ts", "1 day", lambda s: streaming.tumbling(s, "ts", "1 hour", [], [F.count(F.lit(1)).alias("n")]))
    return done.withColumn("since", F.col("since").cast("timestamp_ntz"))


QUERIES = {f.__name__: f for f in (strategies, right_outer, formats, partitioned, price_bands, dear_semi, dear_anti, near_counts, grouped_sets, tiles, ends, last_day, missing_customers, common_nations, hosts, shipping, maths, norms, arrays, parsed, user_side, user_fold, table_function, cogrouped, features, stream_sliding, stream_sessions, stream_tallied, stream_late)}
QUERIES |= {"w6_least": _extremum("min"), "w6_most": _extremum("max")}

SQL = {
    "strategies": "select c_mktsegment, count(*) as n, strategy from orders join customer on o_custkey = c_custkey cross join (values ('merge'), ('shuffle_hash'), ('broadcast')) s(strategy) group by c_mktsegment, strategy",
    "right_outer": "select c_custkey, o_orderkey from orders right join customer on c_custkey = o_custkey",
    "formats": "select n_nationkey, n_name, fmt from nation cross join (values ('csv'), ('json'), ('orc')) f(fmt)",
    "partitioned": "select o_orderkey from orders where o_orderstatus = 'F'",
    "price_bands": "select s_suppkey, p_partkey from supplier join part on p_retailprice between s_acctbal - 2 and s_acctbal + 2",
    "dear_semi": "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 40 * c_acctbal)",
    "dear_anti": "select c_custkey from customer where not exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 40 * c_acctbal)",
    "near_counts": "select l_suppkey, count(distinct l_partkey) as parts, true as near from lineitem group by l_suppkey",
    "grouped_sets": "select o_orderstatus, o_orderpriority, count(*) as n from orders group by grouping sets ((o_orderstatus), (o_orderpriority), ())",
    "tiles": "select p_partkey, cast(ntile(4) over w as int) as tile, percent_rank() over w as share from part window w as (partition by p_size order by p_retailprice, p_partkey)",
    "ends": "select event_id, first_value(event_id) over w as earliest, last_value(event_id) over w as latest, nth_value(event_id, 3) over w as third from events window w as (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following)",
    "last_day": "select event_id, count(*) over (partition by user_id order by ts range between interval 1 day preceding and current row) as n from events",
    "missing_customers": "select c_custkey from customer except select o_custkey from orders where o_orderpriority = '1-URGENT'",
    "common_nations": "select c_nationkey as nation from customer intersect all select s_nationkey from supplier",
    "hosts": "select page_id, lower(regexp_extract(url, '://([^/?#]*)', 1)) as host, length(url) as len, upper(substring(url, 1, 5)) as head from pages",
    "shipping": "select cast(year(o_orderdate) as int) as y, cast(quarter(o_orderdate) as int) as quarter, count(*) as n, max(cast(o_orderdate + interval 1 month as date)) as due from lineitem join orders on l_orderkey = o_orderkey where datediff('day', o_orderdate, l_shipdate) > 60 group by 1, 2",
    "maths": "select p_partkey, least(p_retailprice, 1000 + p_size) as low, greatest(p_size, 25) as high, p_partkey % 7 as rest, cast(floor(abs(p_retailprice - 1200)) as bigint) as off, pow(p_size, 2) as square from part",
    "norms": "with s as (select vec_id, label, list_sum(list_transform(embedding, lambda x: pow(cast(x as double), 4))) as s from embeddings) select a.vec_id as a, b.vec_id as b from s a join s b on a.label = b.label where 2 * a.s <= b.s",
    "arrays": "select l_orderkey, unnest(list_sort(list(l_linenumber) filter (l_linenumber % 2 = 1))[1:2]) as line from lineitem group by l_orderkey",
    "parsed": "select event_id, k, '{\"k\":' || (k + 1) || '}' as again from (select event_id, cast(json_extract_string(props, '$.k') as bigint) as k from events)",
    "user_side": "select a.event_id as aid, b.event_id as bid from events a join events b on a.user_id = b.user_id where a.event_type = 'view' and b.event_type = 'purchase' and sqrt(4 * a.value) + 5 <= sqrt(b.value)",
    "user_fold": "with recursive e as (select user_id, event_id as v, row_number() over (partition by user_id order by event_id) as i, count(*) over (partition by user_id) as n from events), g as (select user_id, i, n, v as g from e where i = 1 union all select e.user_id, e.i, e.n, gcd(g.g, e.v) from g join e on e.user_id = g.user_id and e.i = g.i + 1) select user_id, g from g where i = n",
    "table_function": "select user_id, unnest(range(0, (k - 1) // 16 + 1)) as blk from (select user_id, count(*) as k from events group by user_id)",
    "cogrouped": "select a.event_id as aid, b.event_id as bid from events a join events b on a.user_id = b.user_id where a.event_type = 'view' and b.event_type = 'purchase' and 2 * a.value <= b.value",
    "features": "select ok, line, cbal as f0, sbal as f1 from (select o.o_orderkey as ok, l.l_linenumber as line, c.c_acctbal as cbal, s.s_acctbal as sbal from supplier s, lineitem l, orders o, customer c, part p where s.s_suppkey = l.l_suppkey and l.l_orderkey = o.o_orderkey and o.o_custkey = c.c_custkey and p.p_partkey = l.l_partkey and s.s_acctbal >= c.c_acctbal + 4000 and o.o_totalprice <= 20 * p.p_retailprice)",
    "stream_sliding": "select since, event_type, count(*) as n from (select event_type, unnest([date_trunc('hour', ts), date_trunc('hour', ts) - interval 1 hour]) as since from events) group by 1, 2",
    "stream_sessions": "with b as (select *, case when ts - lag(ts) over w < interval 6 hour then 0 else 1 end as starts from events window w as (partition by user_id order by ts, event_id)), s as (select *, sum(starts) over (partition by user_id order by ts, event_id) as s from b) select min(ts) as since, max(ts) + interval 6 hour as until, user_id, count(*) as n from s group by user_id, s",
    "stream_tallied": "select user_id, count(value) as n, max(value) as most, list_sort(list(value), 'desc')[2] as next from events group by user_id",
    "stream_late": "with m as (select max(ts) filter (event_id % 5 <> 0) - interval 1 day as held, max(ts) - interval 1 day as over from events) select date_trunc('hour', ts) as since, count(*) as n from events, m where date_trunc('hour', ts) + interval 1 hour <= over and (event_id % 5 <> 0 or date_trunc('hour', ts) + interval 1 hour > held) group by 1",
    "w6_least": f"select user_id, min(bid) as v from ({workloads.SQL['w6']}) group by user_id",
    "w6_most": f"select user_id, max(bid) as v from ({workloads.SQL['w6']}) group by user_id",
}
