"""Identities, worked examples and helpers as queries of their own, each with the answer that plain SQL gives."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from ..engine import atom, cq, explain_threshold, threshold_query
from ..exec.bounded_count import bounded_count, capped_count
from ..exec.prune import prune, pruned
from ..gen.graphs import preferential_attachment
from ..graph.neighbours import forward_levels, k_hop_neighbours
from ..io import sinks, sources
from ..io.derived import follow_hot, numbered
from ..io.sources import table
from ..measure.equivalence import equivalent_counts, prune_congruent
from ..measure.spark_metrics import plan_nodes
from ..model import algebra as A
from ..model.query import ThresholdQuery
from ..modes.sample import alias_table, sample_answers, sample_join
from ..plan import rules
from ..plan.compile import to_df
from ..plan.planner import plan_threshold
from ..plan.threshold import classify, witness_bound
from ..udf.prune_table import merge_witness, register
from .graphlike import customer_chain
from .registry import FOLLOW_HOT, pairs_sql, workload
from .streams import _events, _finish
from .tpch import _VALID, _valid, chain3


def _pairs(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey")


def _part_query(spark, sf_dir):
    return cq(atom(table(spark, sf_dir, "lineitem"), {"l_partkey": "part", "l_suppkey": "supp"}, name="lineitem"), out=["part", "supp"])


# Bounds
@workload("threshold_contradiction", "select 3 as lo, 5 as hi, l_partkey as part from lineitem where l_partkey is not null group by 3 having count(distinct l_suppkey) between 3 and 5")
def threshold_contradiction(spark, sf_dir):
    """Parts with 3 to 5 suppliers, and with 5 to 3: bounds that contradict each other hold for none."""
    of = lambda lo, hi: threshold_query(_part_query(spark, sf_dir), ["part"], ["supp"], lo, hi).select(F.lit(lo).alias("lo"), F.lit(hi).alias("hi"), "part")
    return of(5, 3).unionByName(of(3, 5))


@workload("threshold_zero_needs_domain", "select true as rejected, count(*) as answers from (select p_partkey from (select distinct p_partkey from part) left join lineitem on p_partkey = l_partkey group by 1 having count(distinct l_suppkey) <= 25)")
def zero_rejected(spark, sf_dir):
    """No answer without a domain; with the parts as domain, those of at most 25 suppliers."""
    try:
        bounded_count(_pairs(spark, sf_dir), ["l_partkey"], 0, 25)
        rejected = False
    except ValueError:
        rejected = True
    domain = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("part")).distinct()
    answers = threshold_query(_part_query(spark, sf_dir), ["part"], ["supp"], 0, 25, domain)
    return answers.agg(F.count("*").alias("answers")).select(F.lit(rejected).alias("rejected"), "answers")


_GRID = [(lo, hi) for lo in range(6) for hi in (None, *range(6))]


@workload("witness_bounds", """select lo::int as lo, hi::int as hi, (case when hi is null then greatest(lo, 1) else hi + 1 end)::int as t,
case when hi is not null and lo > hi then 'contradiction' when lo > 0 then 'quantified' when hi is null then 'trivial' when hi = 0 then 'none' else 'optional' end as kind
from range(6) a(lo), (select null::bigint as hi union all select * from range(6)) b""")
def witness_bounds(spark, sf_dir):
    return spark.createDataFrame([(lo, hi, witness_bound(lo, hi), classify(lo, hi)) for lo, hi in _GRID], "lo int, hi int, t int, kind string")


@workload("witness_bound_is_tight", "select n, n >= 25 as enough, false as too_few from (select l_partkey, count(distinct l_suppkey) as n from lineitem group by 1) group by 1, 2")
def witness_bound_is_tight(spark, sf_dir):
    """With t = 25 witnesses a count of 25 or more can be told, with one less it can't."""
    p = _pairs(spark, sf_dir)
    n = p.distinct().groupBy("l_partkey").agg(F.count("*").alias("n"))
    told = lambda t: prune(p, ["l_partkey"], t, ["l_suppkey"]).groupBy("l_partkey").agg((F.count("*") >= 25).alias(f"t{t}"))
    return n.join(told(25), "l_partkey").join(told(24), "l_partkey").select("n", F.col("t25").alias("enough"), F.col("t24").alias("too_few")).distinct()


# Rewrites: each side of a rule, evaluated
_CUST = "select o_custkey as cust from orders join lineitem on o_orderkey = l_orderkey group by 1 having count(distinct l_partkey) between 30 and 34"


def _count(child):
    return A.BoundedCount(child, ("cust",), 30, 34)


def _scans(spark, sf_dir):
    return [A.Scan(a) for a in customer_chain(spark, sf_dir, "cust", "part").atoms]


@workload("rule_root_prune", _CUST)
def rule_root_prune(spark, sf_dir):
    orders, line = _scans(spark, sf_dir)
    return to_df(rules.insert_root_prune(_count(A.Project(A.Join(orders, line), ("cust", "part"))), ("part",)))


@workload("rule_push_through_join", _CUST)
def rule_push_through_join(spark, sf_dir):
    orders, line = _scans(spark, sf_dir)
    inner = A.Prune(A.Join(orders, line), ("cust", "order"), ("part",), witness_bound(30, 34))
    return to_df(_count(A.Project(rules.push_prune_join(inner, ("part",)), ("cust", "part"))))


@workload("rule_push_through_projection", _CUST)
def rule_push_through_projection(spark, sf_dir):
    orders, line = _scans(spark, sf_dir)
    return to_df(_count(rules.push_prune_project(A.Prune(A.Project(A.Join(orders, line), ("cust", "part")), ("cust",), ("part",), witness_bound(30, 34)))))


@workload("rule_equivalence", "select * from (values (20, 25, true, true), (1, 3, true, true), (26, 30, false, false)) v(lo, hi, same_keys, congruent)")
def rule_equivalence(spark, sf_dir):
    """A relation cut to its 26 least members a key agrees with the whole one on counts up to 25, and not above."""
    p = _pairs(spark, sf_dir)
    cut = prune(p, ["l_partkey"], 26, ["l_suppkey"])
    rows = [(lo, hi, equivalent_counts(p, cut, ["l_partkey"], lo, hi), prune_congruent(p, cut, ["l_partkey"], witness_bound(lo, hi))) for lo, hi in ((20, 25), (1, 3), (26, 30))]
    return spark.createDataFrame(rows, "lo int, hi int, same_keys boolean, congruent boolean")


# Worked examples
def _directions_sql(lo: int) -> str:
    """Backwards: all two-hop targets count. Forwards: only those of the lo least targets of each node."""
    return f"""select 'backward' as direction, {lo} as lo, x as node from p2 group by x having count(*) >= {lo}
union all select 'forward', {lo}, o.src from (select src, dst, row_number() over (partition by src order by dst) as i from g) o join g on o.dst = g.src where o.i <= {lo} group by o.src having count(distinct g.dst) >= {lo}"""


@workload("example_directions", f"with {pairs_sql(FOLLOW_HOT, 2)} " + " union all ".join(_directions_sql(lo) for lo in (1, 3, 4)))
def example_directions(spark, sf_dir):
    """Nodes with lo two-hop neighbours: pruned sets sent backwards find them, pruned sets extended forwards lose some."""
    e, out = follow_hot(spark, sf_dir), None
    for lo in (1, 3, 4):
        back = k_hop_neighbours(e, 2, lo).select(F.lit("backward").alias("direction"), F.lit(lo).alias("lo"), "node")
        ahead = bounded_count(forward_levels(e, 2, lo), ["x"], lo, None, ["y"]).select(F.lit("forward").alias("direction"), F.lit(lo).alias("lo"), F.col("x").alias("node"))
        part = back.unionByName(ahead)
        out = part if out is None else out.unionByName(part)
    return out


@workload("example_operators", """with g as (select distinct l_partkey as a, l_returnflag as b, l_suppkey as c, l_linenumber as d from lineitem),
r as (select *, row_number() over (partition by a, b order by c, d) as i, count(*) over (partition by a, b) as n from g) select a, b, c, d, n between 2 and 3 as counted from r where i <= 2""")
def example_operators(spark, sf_dir):
    """Two lines of each part and return flag, and whether it has two or three."""
    g = table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("a"), F.col("l_returnflag").alias("b"), F.col("l_suppkey").alias("c"), F.col("l_linenumber").alias("d"))
    held = bounded_count(g, ["a", "b"], 2, 3).withColumn("counted", F.lit(True))
    return g.transform(pruned(["a", "b"], 2)).join(held, ["a", "b"], "left").select("a", "b", "c", "d", F.coalesce("counted", F.lit(False)).alias("counted"))


@workload("explain_plan", """select true as prunes, true as has_width, true as has_sql, count(*) as answers
from (select o_custkey from orders join lineitem on o_orderkey = l_orderkey group by 1 having count(distinct l_partkey) >= 40)""")
def explain_plan(spark, sf_dir):
    """What the explanation says, and the answers of the plan it is of."""
    tq = ThresholdQuery(customer_chain(spark, sf_dir, "cust", "part"), ("cust",), ("part",), 40)
    text = explain_threshold(tq)
    answers = to_df(plan_threshold(tq)).agg(F.count("*").alias("answers"))
    return answers.select(F.lit("prune[" in text).alias("prunes"), F.lit("width of this plan: 2" in text).alias("has_width"), F.lit("having" in text.lower()).alias("has_sql"), "answers")


# Samples and weights
workload("sample_two_way_join", _VALID)(lambda s, d: _valid(s, chain3(s, d), sample_join(*(a.frame() for a in chain3(s, d).atoms), 500, 11), False))
workload("sample_hidden_variable", _VALID)(lambda s, d: _valid(s, chain3(s, d).project(["cust", "supp"]), sample_answers(chain3(s, d).project(["cust", "supp"]), 500, 13), False))


@workload("alias_table_shares", "select s_nationkey as nation, round(count(*) / (select count(*) from supplier), 9) as share from supplier where s_nationkey is not null group by 1")
def alias_table_shares(spark, sf_dir):
    """What an alias table gives each item: its own part of its slot and the rests of others', as its weight's share."""
    w = table(spark, sf_dir, "supplier").where("s_nationkey is not null").groupBy(F.col("s_nationkey").cast("long").alias("nation")).agg(F.count("*").alias("w")).withColumn("b", F.lit(0).cast("long"))
    t = alias_table(w, "nation", "w", "b")
    n = t.groupBy("bucket").agg(F.count("*").alias("slots"))
    parts = t.select("bucket", F.col("item").alias("nation"), F.col("prob").alias("p")).unionByName(t.select("bucket", F.col("other").alias("nation"), (1 - F.col("prob")).alias("p")))
    return parts.join(n, "bucket").groupBy(F.col("nation").cast("int").alias("nation")).agg(F.round(F.sum(F.col("p") / F.col("slots")), 9).alias("share"))


# SQL functions and aggregates
@workload("udf_count_upto", "select l_suppkey, least(20, count(distinct l_partkey)) as n, count(distinct l_partkey) between 5 and 60 as inside from lineitem group by 1")
def udf_count_upto(spark, sf_dir):
    register(spark)
    prune(_pairs(spark, sf_dir), ["l_suppkey"], 61, ["l_partkey"]).createOrReplaceTempView("few_parts")
    few = spark.sql("select l_suppkey, count_upto(l_partkey, 20) as n from few_parts group by 1")
    inside = spark.sql("select l_suppkey, within_bounds(count(*), 5, 60) as inside from few_parts group by 1")
    return few.join(inside, "l_suppkey")


@workload("udf_merge_witness", "select l_suppkey, list_slice(list_sort(list(distinct l_partkey)), 1, 5) as first_five from lineitem group by 1")
def udf_merge_witness(spark, sf_dir):
    """The five least parts of each supplier, from two halves of the lines."""
    line = table(spark, sf_dir, "lineitem")
    half = lambda cond, name: prune(line.where(cond).select("l_suppkey", "l_partkey"), ["l_suppkey"], 5, ["l_partkey"], "array").select("l_suppkey", F.transform("witnesses", lambda w: w["l_partkey"]).alias(name))
    both = half("l_returnflag = 'R'", "a").join(half("l_returnflag <> 'R'", "b"), "l_suppkey", "full")
    empty = F.array().cast("array<bigint>")
    return both.select("l_suppkey", merge_witness(F.coalesce("a", empty), F.coalesce("b", empty), 5).alias("first_five"))


workload("transform_pruned", "select l_partkey, l_suppkey from (select l_partkey, l_suppkey, row_number() over (partition by l_partkey order by l_suppkey) as i from (select distinct l_partkey, l_suppkey from lineitem)) where i <= 2")(
    lambda s, d: _pairs(s, d).transform(pruned(["l_partkey"], 2, ["l_suppkey"])))

# Sources and sinks
for _fmt in ("csv", "json", "orc", "parquet", "text"):
    workload(f"source_edges_{_fmt}", f"select src, dst from {FOLLOW_HOT}")(lambda s, d, fmt=_fmt: _written_edges(s, d, fmt))


def _written_edges(spark, sf_dir, fmt):
    """The sparse graph, written in a format and read back as an edge list; lines that are no edges are left out."""
    path = f"{sinks.work_folder(spark)}/edges-{uuid.uuid4().hex}"
    e = follow_hot(spark, sf_dir)
    if fmt == "text":
        lines = e.select(F.concat_ws("\t", "src", "dst").alias("value")).unionByName(spark.createDataFrame([("not an edge",), ("1\tx",)], "value string"))
        lines.write.text(path)
    else:
        e.write.format(fmt).option("header", True).save(path)
    return sources.edges(spark, path, fmt)


@workload("sink_bucketed", "select o_custkey, count(*) as n from orders group by 1 having count(*) >= 12")
def sink_bucketed(spark, sf_dir):
    """Settled by customer: the count needs no shuffle."""
    return sinks.settle(table(spark, sf_dir, "orders").select("o_custkey", "o_orderkey"), "o_custkey").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n >= 12")


@workload("sink_partitioned", "select o_orderstatus as status, count(*) as n from orders where o_orderstatus = 'F' group by 1")
def sink_partitioned(spark, sf_dir):
    path = f"{sinks.work_folder(spark)}/parts-{uuid.uuid4().hex}"
    sinks.write(table(spark, sf_dir, "orders").select("o_orderkey", F.col("o_orderstatus").alias("status")), path, partition_by=["status"])
    return spark.read.parquet(path).where("status = 'F'").groupBy("status").agg(F.count("*").alias("n"))


@workload("sink_memory", "select user_id, event_id from events where user_id < 5")
def sink_memory(spark, sf_dir):
    name = f"kept_{uuid.uuid4().hex}"
    sinks.stream_to(_events(spark, sf_dir).where("user_id < 5").select("user_id", "event_id"), name).awaitTermination()
    return spark.table(name)


@workload("stream_update_mode", "select user_id, count(*) as n from events group by 1")
def stream_update_mode(spark, sf_dir):
    """Update mode gives each key's last count once it has changed; all comes in one batch here."""
    return _finish(_events(spark, sf_dir).groupBy("user_id").agg(F.count("*").alias("n")), "update")


@workload("generated_degree_law", "select count(*) as nodes, true as no_loops, true as earlier_targets, true as few_repeats, true as hubs from customer where c_custkey is not null")
def generated_degree_law(spark, sf_dir, m0=10):
    """The customers join a graph one by one. No loops, only earlier targets, m0 edges a node but for a few repeats, and hubs far above the mean."""
    nodes = numbered(table(spark, sf_dir, "customer"), "c_custkey")
    g = preferential_attachment(spark, 0, m0, 1, nodes=nodes)
    row = g.agg(F.count("*").alias("m"), F.count(F.when(F.col("src") == F.col("dst"), 1)).alias("loops"), F.count(F.when(F.col("dst") >= F.col("src"), 1)).alias("later"))
    top = g.groupBy("dst").agg(F.count("*").alias("d")).agg(F.max("d").alias("top"))
    m, n = F.col("m"), F.col("nodes")
    return row.crossJoin(top).crossJoin(nodes.agg(F.count("*").alias("nodes"))).select("nodes", (F.col("loops") == 0).alias("no_loops"), (F.col("later") == 0).alias("earlier_targets"), ((m > 0.75 * n * m0) & (m <= n * m0)).alias("few_repeats"), (F.col("top") > 5 * m / n).alias("hubs"))


@workload("plan_partial_and_final", """with c as (select count(*) as n, count(distinct l_suppkey) as s from lineitem group by l_partkey)
select true as partial_below, true as one_exchange, true as capped_below, count(*) filter (n >= 30) as counted, coalesce(sum(least(s, 5)), 0)::bigint as kept from c""")
def plan_partial_and_final(spark, sf_dir):
    """Counts are summed in the tasks before they travel, and a prune's group limit runs on both sides of its exchange; and what both plans give."""
    held, kept = bounded_count(_pairs(spark, sf_dir), ["l_partkey"], 30, distinct=False), prune(_pairs(spark, sf_dir), ["l_partkey"], 5, ["l_suppkey"])
    count, cap = plan_nodes(held), plan_nodes(kept)
    facts = {"partial_below": count["HashAggregate"] == 2, "one_exchange": count["Exchange"] == 1, "capped_below": cap["WindowGroupLimit"] == 2}
    rows = held.agg(F.count("*").alias("counted")).crossJoin(kept.agg(F.count("*").alias("kept")))
    return rows.select(*[F.lit(v).alias(k) for k, v in facts.items()], "counted", "kept")


workload("capped_count_range", "select l_partkey, least(8, count(distinct l_suppkey)) as witness_count, count(distinct l_suppkey) >= 8 as saturated from lineitem where l_quantity < 10 group by 1")(
    lambda s, d: capped_count(table(s, d, "lineitem").where("l_quantity < 10").select("l_partkey", "l_suppkey"), ["l_partkey"], 8, ["l_suppkey"]))
