"""Surrounding operators, each in a threshold context: projections, filters, joins, aggregates, windows, sorts, sets, functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..exec.bounded_count import bounded_count
from ..exec.prune import prune, prune_union, pruned
from ..io.derived import follow_hot
from ..io.sources import table as t
from ..modes.sample import prefix_sums, range_lookup
from .registry import FOLLOW_HOT, workload

n_rows = lambda: F.count("*").alias("n")

# Projections and filters
workload("project_distinct", "select distinct l_partkey, l_returnflag from lineitem")(lambda s, d: t(s, d, "lineitem").select("l_partkey", "l_returnflag").distinct())
workload("project_bag", "select l_partkey, l_returnflag from lineitem")(lambda s, d: t(s, d, "lineitem").select("l_partkey", "l_returnflag"))
workload("project_case", "select case when p_size < 10 then 'small' when p_size < 30 then 'middle' else 'large' end as kind, p_brand, count(*) as n from part group by 1, 2 having count(*) >= 3")(
    lambda s, d: t(s, d, "part").groupBy(F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "middle").otherwise("large").alias("kind"), "p_brand").agg(n_rows()).where("n >= 3"))
workload("filter_literal", "select p_partkey, p_size from part where p_brand = 'Brand#2'")(lambda s, d: t(s, d, "part").where(F.col("p_brand") == "Brand#2").select("p_partkey", "p_size"))


@workload("filter_self_equal", f"select src as node from {FOLLOW_HOT} where src = dst")
def filter_self_equal(spark, sf_dir):
    """A variable used twice in one atom."""
    from ..engine import atom

    return atom(follow_hot(spark, sf_dir), {"src": "node", "dst": "node"}).frame()


workload("filter_range", "select o_custkey, count(*) as n from orders where o_totalprice between 1000 and 200000 group by 1 having count(*) >= 5")(lambda s, d: t(s, d, "orders").where(F.col("o_totalprice").between(1000, 200000)).groupBy("o_custkey").agg(n_rows()).where("n >= 5"))
workload("filter_in", "select l_partkey from lineitem where l_returnflag in ('R', 'A') group by 1 having count(distinct l_suppkey) >= 10")(lambda s, d: bounded_count(t(s, d, "lineitem").where(F.col("l_returnflag").isin("R", "A")).select("l_partkey", "l_suppkey"), ["l_partkey"], 10))
workload("filter_null", "select count(*) filter (o_orderpriority is null) as nulls, count(*) filter (o_orderpriority is not distinct from o_orderpriority) as same from orders")(
    lambda s, d: t(s, d, "orders").agg(F.count(F.when(F.col("o_orderpriority").isNull(), 1)).alias("nulls"), F.count(F.when(F.col("o_orderpriority").eqNullSafe(F.col("o_orderpriority")), 1)).alias("same")))
workload("filter_like", "select s_suppkey from supplier where s_name like 'Supplier#%7'")(lambda s, d: t(s, d, "supplier").where(F.col("s_name").like("Supplier#%7")).select("s_suppkey"))
workload("filter_exists", "select o_orderkey from orders where exists (select 1 from lineitem where l_orderkey = o_orderkey and l_returnflag = 'R')")(lambda s, d: t(s, d, "orders").join(t(s, d, "lineitem").where("l_returnflag = 'R'"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey"))
workload("filter_not_exists", "select o_orderkey from orders where not exists (select 1 from lineitem where l_orderkey = o_orderkey)")(lambda s, d: t(s, d, "orders").join(t(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey"))
workload("having_count_distinct", "select l_suppkey from lineitem group by 1 having count(distinct l_partkey) >= 200")(lambda s, d: bounded_count(t(s, d, "lineitem").select("l_suppkey", "l_partkey").transform(pruned(["l_suppkey"], 200)), ["l_suppkey"], 200))


@workload("where_count_subquery", "select c_custkey from customer where (select count(*) from orders where o_custkey = c_custkey) > 10")
def where_count_subquery(spark, sf_dir):
    """The correlated form; the optimizer turns it into an aggregate and an outer join."""
    t(spark, sf_dir, "customer").createOrReplaceTempView("customer_v")
    t(spark, sf_dir, "orders").createOrReplaceTempView("orders_v")
    return spark.sql("select c_custkey from customer_v where (select count(*) from orders_v where o_custkey = c_custkey) > 10")


@workload("sql_front_end", "select o_custkey as o_o_custkey from orders join lineitem on o_orderkey = l_orderkey where l_quantity > 5 group by 1 having count(distinct l_partkey) >= 35")
def sql_front_end(spark, sf_dir):
    """A HAVING COUNT statement, run through the pruned planner."""
    from ..sql.frontend import register, run

    register(spark, {"orders_v": t(spark, sf_dir, "orders"), "lineitem_v": t(spark, sf_dir, "lineitem")})
    return run(spark, "SELECT o.o_custkey FROM orders_v o, lineitem_v l WHERE o.o_orderkey = l.l_orderkey AND l.l_quantity > 5 GROUP BY o.o_custkey HAVING COUNT(DISTINCT l.l_partkey) >= 35")


# Joins
_DUO = "select l_partkey as part, l_suppkey as supp, count(*) as n from lineitem group by 1, 2"
workload("join_natural", f"with a as ({_DUO}), b as (select distinct l_partkey as part, l_suppkey as supp from lineitem where l_returnflag = 'R') select part, supp, n from a natural join b where n >= 2")(
    lambda s, d: t(s, d, "lineitem").groupBy(F.col("l_partkey").alias("part"), F.col("l_suppkey").alias("supp")).agg(n_rows()).where("n >= 2").join(t(s, d, "lineitem").where("l_returnflag = 'R'").select(F.col("l_partkey").alias("part"), F.col("l_suppkey").alias("supp")).distinct(), ["part", "supp"]))
workload("join_semi", "select c_custkey from customer where c_custkey in (select o_custkey from orders group by 1 having count(*) >= 12)")(lambda s, d: t(s, d, "customer").select("c_custkey").join(bounded_count(t(s, d, "orders").select(F.col("o_custkey").alias("c_custkey")), ["c_custkey"], 12, distinct=False), "c_custkey", "left_semi"))
workload("join_anti", "select c_custkey from customer where c_custkey not in (select o_custkey from orders group by 1 having count(*) >= 12)")(lambda s, d: t(s, d, "customer").select("c_custkey").join(bounded_count(t(s, d, "orders").select(F.col("o_custkey").alias("c_custkey")), ["c_custkey"], 12, distinct=False), "c_custkey", "left_anti"))
workload("join_left_zero", "select n_nationkey, count(s_suppkey) as n from nation left join supplier on s_nationkey = n_nationkey group by 1")(lambda s, d: t(s, d, "nation").join(t(s, d, "supplier"), F.col("s_nationkey") == F.col("n_nationkey"), "left").groupBy("n_nationkey").agg(F.count("s_suppkey").alias("n")))
workload("join_full_outer", "select coalesce(a.k, b.k) as k, a.n as r, b.n as f from (select l_suppkey as k, count(*) as n from lineitem where l_returnflag = 'R' and l_quantity > 45 group by 1) a full join (select l_suppkey as k, count(*) as n from lineitem where l_returnflag = 'A' and l_quantity > 45 group by 1) b on a.k = b.k")(
    lambda s, d: _side(s, d, "R").withColumnRenamed("n", "r").join(_side(s, d, "A").withColumnRenamed("n", "f"), "k", "full"))


def _side(spark, sf_dir, flag):
    return t(spark, sf_dir, "lineitem").where((F.col("l_returnflag") == flag) & (F.col("l_quantity") > 45)).groupBy(F.col("l_suppkey").alias("k")).agg(n_rows())


workload("join_cross", "select r_name, o_orderstatus from region cross join (select distinct o_orderstatus from orders)")(lambda s, d: t(s, d, "region").select("r_name").crossJoin(t(s, d, "orders").select("o_orderstatus").distinct()))
for _hint in ("broadcast", "shuffle_hash", "merge"):
    workload(f"join_hint_{_hint}", "select s_nationkey as nation, count(*) as n from lineitem join supplier on l_suppkey = s_suppkey group by 1 having count(*) >= 100")(
        lambda s, d, hint=_hint: t(s, d, "lineitem").select("l_suppkey").join(t(s, d, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").alias("nation")).hint(hint), "l_suppkey").groupBy("nation").agg(n_rows()).where("n >= 100"))


@workload("join_range", "with w as (select o_orderkey, sum(1 + o_orderkey % 3) over (order by o_orderkey) as hi, 1 + o_orderkey % 3 as w from orders) select r.rank, o_orderkey from (select range * 7 as rank from range(100)) r join w on r.rank >= hi - w and r.rank < hi")
def join_range(spark, sf_dir):
    """Ranks looked up in running sums, through cells instead of a nested loop."""
    w = t(spark, sf_dir, "orders").select("o_orderkey", (1 + F.col("o_orderkey") % 3).alias("_w"))
    return range_lookup(spark.range(100).select((F.col("id") * 7).alias("rank")).withColumn("_r", F.col("rank")), prefix_sums(w, [], ["o_orderkey"]), [], step=8).select("rank", "o_orderkey")


@workload("join_asof", """select p.event_id, (select max(v.ts) from events v where v.user_id = p.user_id and v.event_type = 'view' and v.ts <= p.ts) as last_view from events p where p.event_type = 'purchase'""")
def join_asof(spark, sf_dir):
    """The last view at or before each purchase: one pass over both, ordered by time."""
    e = t(spark, sf_dir, "events").where(F.col("event_type").isin("view", "purchase")).select("event_id", "user_id", "event_type", "ts")
    order = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    return e.withColumn("last_view", F.max(F.when(F.col("event_type") == "view", F.col("ts"))).over(order)).where("event_type = 'purchase'").select("event_id", "last_view")


@workload("join_interval", """select a.user_id from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 1 hour group by 1 having count(*) >= 1""")
def join_interval(spark, sf_dir):
    """Users with a pair of events within an hour: cells of an hour make it an equi-join."""
    e = t(spark, sf_dir, "events").select("user_id", "event_id", F.unix_seconds(F.col("ts").cast("timestamp")).alias("s"), F.col("ts"))
    cell = F.floor(F.col("s") / 3600)
    a = e.select("user_id", F.col("ts").alias("a_ts"), F.explode(F.array(cell, cell + 1)).alias("cell"))
    b = e.select("user_id", F.col("ts").alias("b_ts"), cell.alias("cell"))
    hit = a.join(b, ["user_id", "cell"]).where((F.col("b_ts") > F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr("interval 1 hour")))
    return hit.select("user_id").distinct()


@workload("join_lateral_topt", "select n_nationkey, s_suppkey from (select n_nationkey, s_suppkey, row_number() over (partition by n_nationkey order by s_suppkey) as i from nation join supplier on s_nationkey = n_nationkey) where i <= 3")
def join_lateral_topt(spark, sf_dir):
    t(spark, sf_dir, "nation").createOrReplaceTempView("nation_v")
    t(spark, sf_dir, "supplier").createOrReplaceTempView("supplier_v")
    return spark.sql("select n_nationkey, s_suppkey from nation_v, lateral (select s_suppkey from supplier_v where s_nationkey = n_nationkey order by s_suppkey limit 3)")


# Aggregates
workload("agg_count_having", "select o_custkey, count(*) as n from orders group by 1 having count(*) between 8 and 12")(lambda s, d: t(s, d, "orders").groupBy("o_custkey").agg(n_rows()).where("n between 8 and 12"))
workload("agg_count_distinct", "select l_suppkey, count(distinct l_partkey) as parts, count(distinct l_orderkey) as orders from lineitem group by 1")(lambda s, d: t(s, d, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_orderkey").alias("orders")))
workload("agg_distinct_onepass", "select l_suppkey, count(distinct l_partkey) as parts from lineitem group by 1")(lambda s, d: t(s, d, "lineitem").select("l_suppkey", "l_partkey").repartition("l_suppkey").distinct().groupBy("l_suppkey").agg(F.count("*").alias("parts")))
workload("agg_saturating", "select l_suppkey, cast(least(500, sum(cast(l_quantity as bigint))) as bigint) as qty from lineitem group by 1")(lambda s, d: t(s, d, "lineitem").groupBy("l_suppkey").agg(F.least(F.lit(500).cast("long"), F.sum(F.col("l_quantity").cast("long"))).alias("qty")))
workload("agg_collect_witness", "select l_suppkey, least(20, count(distinct l_partkey)) as n, min(l_partkey) as least from lineitem group by 1")(
    lambda s, d: prune(t(s, d, "lineitem").select("l_suppkey", "l_partkey"), ["l_suppkey"], 20, ["l_partkey"], "array").select("l_suppkey", F.size("witnesses").cast("long").alias("n"), F.array_min("witnesses")["l_partkey"].alias("least")))
_CUBE = "select c_nationkey as nation, c_mktsegment as segment, o_orderstatus as status, count(*) as n from customer join orders on c_custkey = o_custkey group by {}(c_nationkey, c_mktsegment, o_orderstatus) having count(*) >= 40"


def _wide(spark, sf_dir):
    return t(spark, sf_dir, "customer").join(t(spark, sf_dir, "orders"), F.col("c_custkey") == F.col("o_custkey")).select(F.col("c_nationkey").alias("nation"), F.col("c_mktsegment").alias("segment"), F.col("o_orderstatus").alias("status"))


workload("agg_cube_threshold", _CUBE.format("cube"))(lambda s, d: _wide(s, d).cube("nation", "segment", "status").agg(n_rows()).where("n >= 40"))
workload("agg_rollup_threshold", _CUBE.format("rollup"))(lambda s, d: _wide(s, d).rollup("nation", "segment", "status").agg(n_rows()).where("n >= 40"))
workload("agg_grouping_sets", "select c_nationkey as nation, c_mktsegment as segment, count(*) as n from customer join orders on c_custkey = o_custkey group by grouping sets ((c_nationkey), (c_mktsegment)) having count(*) >= 100")(
    lambda s, d: _wide(s, d).groupingSets([["nation"], ["segment"]], "nation", "segment").agg(n_rows()).where("n >= 100"))
workload("agg_basic", "select o_orderstatus as status, count(*) as n, min(o_totalprice) as least, max(o_totalprice) as most, round(avg(o_totalprice), 2) as mean, round(stddev(o_totalprice), 2) as spread, count(*) filter (o_totalprice > 100000) as dear from orders group by 1")(
    lambda s, d: t(s, d, "orders").groupBy(F.col("o_orderstatus").alias("status")).agg(n_rows(), F.min("o_totalprice").alias("least"), F.max("o_totalprice").alias("most"), F.round(F.avg("o_totalprice"), 2).alias("mean"), F.round(F.stddev("o_totalprice"), 2).alias("spread"), F.count(F.when(F.col("o_totalprice") > 100000, 1)).alias("dear")))
workload("agg_approx", "select l_returnflag, count(distinct l_partkey) as parts, true as parts_near, true as supps_near, true as median_near from lineitem group by 1")(lambda s, d: _approx(s, d))


def _approx(spark, sf_dir):
    """Approximate aggregates next to the exact ones: each within its bound."""
    near = lambda a, b, most: F.abs(a - F.col(b)) <= most * F.col(b)
    g = t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(
        F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("supps"), F.approx_count_distinct("l_partkey", 0.05).alias("a"),
        F.hll_sketch_estimate(F.hll_sketch_agg("l_suppkey")).alias("b"), F.approx_percentile("l_quantity", 0.5).alias("c"), F.percentile("l_quantity", F.lit(0.5)).alias("m"))
    return g.select("l_returnflag", "parts", near(F.col("a"), "parts", 0.2).alias("parts_near"), near(F.col("b"), "supps", 0.1).alias("supps_near"), (F.abs(F.col("c") - F.col("m")) <= 1).alias("median_near"))


workload("agg_pivot", "select user_id, count(*) filter (event_type = 'view') >= 10 as views, count(*) filter (event_type = 'purchase') >= 10 as purchases from events where event_type in ('view', 'purchase') group by 1")(
    lambda s, d: t(s, d, "events").groupBy("user_id").pivot("event_type", ["view", "purchase"]).count().where("view is not null or purchase is not null").select("user_id", (F.coalesce("view", F.lit(0)) >= 10).alias("views"), (F.coalesce("purchase", F.lit(0)) >= 10).alias("purchases")))

# Windows
_by = lambda *k: Window.partitionBy(*k)
workload("window_group_size", "select o_orderkey, o_custkey, count(*) over (partition by o_custkey) as cnt from orders")(lambda s, d: t(s, d, "orders").select("o_orderkey", "o_custkey", F.count("*").over(_by("o_custkey")).alias("cnt")))
workload("win_group_size", "select o_orderkey, cnt from (select o_orderkey, count(*) over (partition by o_custkey) as cnt from orders) where cnt >= 12")(lambda s, d: t(s, d, "orders").select("o_orderkey", F.count("*").over(_by("o_custkey")).alias("cnt")).where("cnt >= 12"))
for _fn, _name in ((F.row_number, "row_number"), (F.rank, "rank"), (F.dense_rank, "dense_rank")):
    _o = "o_orderdate, o_orderkey" if _name == "row_number" else "o_orderstatus"
    workload(f"win_{_name}", f"select * from (select o_orderkey, o_custkey, {_name}() over (partition by o_custkey order by {_o}) as i from orders) where i <= 3")(
        lambda s, d, fn=_fn, o=_o: t(s, d, "orders").select("o_orderkey", "o_custkey", fn().over(_by("o_custkey").orderBy(*o.split(", "))).cast("long").alias("i")).where("i <= 3"))
workload("win_running_sum", "select event_id, sum(1) over (partition by user_id order by ts, event_id rows unbounded preceding)::bigint as seen from events")(lambda s, d: t(s, d, "events").select("event_id", F.sum(F.lit(1)).over(_by("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)).alias("seen")))
workload("win_range_frame", "select o_orderkey, count(*) over (partition by o_custkey order by o_totalprice range between 10000 preceding and current row) as near from orders")(lambda s, d: t(s, d, "orders").select("o_orderkey", F.count("*").over(_by("o_custkey").orderBy("o_totalprice").rangeBetween(-10000, 0)).alias("near")))
workload("win_lead_lag", "select event_id, lead(event_id) over w as nxt, lag(event_id) over w as prev, nth_value(event_id, 2) over (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following) as second from events window w as (partition by user_id order by ts, event_id)")(
    lambda s, d: t(s, d, "events").select("event_id", F.lead("event_id").over(_by("user_id").orderBy("ts", "event_id")).alias("nxt"), F.lag("event_id").over(_by("user_id").orderBy("ts", "event_id")).alias("prev"), F.nth_value("event_id", 2).over(_by("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("second")))
workload("win_distribution", "select o_orderkey, ntile(4) over w as quarter, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd from orders window w as (partition by o_custkey order by o_totalprice, o_orderkey)")(
    lambda s, d: t(s, d, "orders").select("o_orderkey", *[c.alias(n) for c, n in ((F.ntile(4).over(_by("o_custkey").orderBy("o_totalprice", "o_orderkey")).cast("long"), "quarter"), (F.round(F.percent_rank().over(_by("o_custkey").orderBy("o_totalprice", "o_orderkey")), 6), "pr"), (F.round(F.cume_dist().over(_by("o_custkey").orderBy("o_totalprice", "o_orderkey")), 6), "cd"))]))
workload("win_group_slice", "select o_custkey, o_orderkey from (select o_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_orderkey) as i from orders) where i between 3 and 5")(lambda s, d: t(s, d, "orders").select("o_custkey", "o_orderkey", F.row_number().over(_by("o_custkey").orderBy("o_orderkey")).alias("i")).where("i between 3 and 5").drop("i"))

# Sorts, limits, sets
workload("topk_global", "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20")(lambda s, d: t(s, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20))
workload("topk_per_group", "select o_custkey, o_orderkey from (select o_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_orderkey) as i from orders) where i <= 2")(lambda s, d: prune(t(s, d, "orders").select("o_custkey", "o_orderkey"), ["o_custkey"], 2, ["o_orderkey"]))
workload("limit_union", "select o_custkey from (select o_custkey from orders union select c_custkey from customer) order by 1 limit 10")(
    lambda s, d: prune_union([t(s, d, "orders").select("o_custkey"), t(s, d, "customer").select(F.col("c_custkey").alias("o_custkey"))], [], 10, ["o_custkey"]).orderBy("o_custkey").limit(10))
workload("sort_global", "select o_orderkey from orders where o_totalprice > 150000 order by o_totalprice")(lambda s, d: t(s, d, "orders").where("o_totalprice > 150000").orderBy("o_totalprice").select("o_orderkey"))
_flag = lambda s, d, f: t(s, d, "lineitem").where((F.col("l_returnflag") == f) & (F.col("l_quantity") > 40)).select("l_partkey")
_FLAG = "select l_partkey from lineitem where l_returnflag = '{}' and l_quantity > 40"
workload("set_union", f"{_FLAG.format('R')} union {_FLAG.format('A')}")(lambda s, d: _flag(s, d, "R").union(_flag(s, d, "A")).distinct())
workload("set_union_all", f"{_FLAG.format('R')} union all {_FLAG.format('A')}")(lambda s, d: _flag(s, d, "R").unionByName(_flag(s, d, "A")))
workload("set_intersect", f"{_FLAG.format('R')} intersect {_FLAG.format('A')}")(lambda s, d: _flag(s, d, "R").intersect(_flag(s, d, "A")))
workload("set_except", f"{_FLAG.format('R')} except {_FLAG.format('A')}")(lambda s, d: _flag(s, d, "R").subtract(_flag(s, d, "A")))
workload("set_except_all", f"{_FLAG.format('R')} except all {_FLAG.format('A')}")(lambda s, d: _flag(s, d, "R").exceptAll(_flag(s, d, "A")))

# Functions
workload("fn_string", "select lower(split_part(regexp_replace(url, '^https?://', ''), '/', 1)) as host, count(*) as n, max(length(url)) as longest from pages group by 1 having count(*) >= 2")(
    lambda s, d: t(s, d, "pages").groupBy(F.lower(F.split_part(F.regexp_replace("url", "^https?://", ""), F.lit("/"), F.lit(1))).alias("host")).agg(n_rows(), F.max(F.length("url")).cast("long").alias("longest")).where("n >= 2"))
workload("fn_date", "select user_id, date_trunc('month', ts) as month, count(*) as n from events group by 1, 2 having count(*) >= 8")(lambda s, d: t(s, d, "events").groupBy("user_id", F.date_trunc("month", "ts").cast("timestamp_ntz").alias("month")).agg(n_rows()).where("n >= 8"))
workload("fn_math", "select cast(floor(log10(greatest(o_totalprice, 1))) as bigint) as decade, count(*) as n, round(max(pow(o_totalprice / 1000, 2)), 2) as most from orders group by 1")(lambda s, d: t(s, d, "orders").groupBy(F.floor(F.log10(F.greatest("o_totalprice", F.lit(1)))).alias("decade")).agg(n_rows(), F.round(F.max(F.pow(F.col("o_totalprice") / 1000, F.lit(2))), 2).alias("most")))


@workload("fn_array", "select o_custkey, count(distinct o_orderstatus) as kinds, min(o_orderkey) as least, count(*) filter (o_orderkey % 2 = 0) as even from (select *, row_number() over (partition by o_custkey order by o_orderkey, o_orderstatus) as i from orders) where i <= 12 group by 1")
def fn_array(spark, sf_dir):
    """Array functions over the first twelve orders of each customer."""
    w = prune(t(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", "o_orderstatus"), ["o_custkey"], 12, ["o_orderkey", "o_orderstatus"]).groupBy("o_custkey").agg(F.collect_list("o_orderkey").alias("a"), F.collect_set("o_orderstatus").alias("b"))
    return w.select("o_custkey", F.size(F.array_distinct("b")).cast("long").alias("kinds"), F.element_at(F.slice(F.array_sort("a"), 1, 1), 1).alias("least"), F.size(F.filter("a", lambda x: x % 2 == 0)).cast("long").alias("even"))


@workload("fn_map", "select user_id, count(*) as kinds from (select user_id, event_type, count(*) as n from events group by 1, 2) where n >= 15 group by 1")
def fn_map(spark, sf_dir):
    c = t(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(n_rows())
    m = c.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.size(F.map_keys(F.map_filter("m", lambda k, v: v >= 15))).cast("long").alias("kinds")).where("kinds > 0")


workload("fn_json", "select event_type, count(distinct cast(json_extract_string(props, '$.k') as int)) as ks from events group by 1")(lambda s, d: t(s, d, "events").groupBy("event_type").agg(F.count_distinct(F.from_json("props", "k int")["k"]).alias("ks")))
workload("fn_hash", "select p_partkey % 16 as bucket, count(*) as n, min(md5(p_name)) as digest, max(sha256(p_name)) as long_digest, true as no_collision from part group by 1")(
    lambda s, d: t(s, d, "part").groupBy(F.pmod("p_partkey", F.lit(16)).alias("bucket")).agg(n_rows(), F.min(F.md5("p_name")).alias("digest"), F.max(F.sha2("p_name", 256)).alias("long_digest"), (F.count_distinct(F.xxhash64("p_partkey")) == F.count_distinct("p_partkey")).alias("no_collision")))


@workload("fn_vector", "select vec_id, label from (select vec_id, label, list_dot_product(embedding::double[], embedding::double[]) as q from embeddings) where q >= 0.5")
def fn_vector(spark, sf_dir):
    dot = F.aggregate(F.zip_with("embedding", "embedding", lambda a, b: a.cast("double") * b), F.lit(0.0), lambda acc, v: acc + v)
    return t(spark, sf_dir, "embeddings").where(dot >= 0.5).select("vec_id", "label")


@workload("knn_threshold", """with v as (select vec_id, embedding::double[] as e from embeddings)
select q.vec_id as q_id from v q join v on q.vec_id <> v.vec_id where q.vec_id % 50 = 0 and list_dot_product(q.e, v.e) / sqrt(list_dot_product(q.e, q.e) * list_dot_product(v.e, v.e)) >= 0.3 group by 1 having count(*) >= 3""")
def knn_threshold(spark, sf_dir, least=0.3, lo=3):
    """Query vectors (ids divisible by 50) with lo or more other vectors above a cosine bound, in blocks of all rows."""
    v = t(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    q = v.where("vec_id % 50 = 0").select(F.col("vec_id").alias("q_id"), F.col("e").alias("q"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda acc, x: acc + x)
    blocks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    block = q.withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))).join(v.withColumn("b", F.pmod(F.hash("vec_id"), F.lit(blocks)).cast("int")), "b")
    hit = block.where((F.col("q_id") != F.col("vec_id")) & (dot("q", "e") / F.sqrt(dot("q", "q") * dot("e", "e")) >= least))
    return bounded_count(hit.select("q_id", "vec_id"), ["q_id"], lo)


workload("scan_catalog", "select 'orders' as name, count(*) as n from orders")(lambda s, d: _scan(s, d))


def _scan(spark, sf_dir):
    from ..model.catalog import validate

    return validate(t(spark, sf_dir, "orders"), "orders").agg(n_rows()).select(F.lit("orders").alias("name"), "n")
