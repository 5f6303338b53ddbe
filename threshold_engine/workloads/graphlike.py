"""Limit, path, curation and monitoring queries over the given tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..engine import atom, cq, limit_query, path_threshold, threshold_all, threshold_query, threshold_union
from ..exec.bounded_count import bounded_count
from ..graph.rpq import label, path_pairs
from ..graph.varpath import reach
from ..io.derived import typed_edges
from ..io.sources import table, values
from ..measure.validity import limit_ok
from .registry import TYPED, workload


def _t(spark, sf_dir, *names):
    return [table(spark, sf_dir, n) for n in names]


def tq1_query(spark, sf_dir, brand):
    part, line = _t(spark, sf_dir, "part", "lineitem")
    return cq(atom(part, {"p_partkey": "part"}, F.col("p_brand") == brand, "part"), atom(line, {"l_partkey": "part", "l_orderkey": "order"}, name="lineitem"), out=["part", "order"])


_TQ1 = "select distinct p_partkey as part, l_orderkey as \"order\" from part join lineitem on p_partkey = l_partkey where p_brand = 'Brand#2'"


@workload("tq1_limit_join", f"{_TQ1} order by 1, 2 limit 10")
def tq1_limit_join(spark, sf_dir, brand="Brand#2", n=10):
    return limit_query(tq1_query(spark, sf_dir, brand), n, canonical=True)


@workload("tq1_limit_validity", f"select least(10, count(*))::bigint as n_rows, least(10, count(*))::bigint as n_valid, least(10, count(*))::bigint as n_distinct, least(10, count(*))::bigint as n_wanted, true as ok from ({_TQ1})")
def tq1_limit_validity(spark, sf_dir, brand="Brand#2", n=10):
    from ..baseline.naive import all_answers

    q = tq1_query(spark, sf_dir, brand)
    return limit_ok(limit_query(q, n), all_answers(q), n)


def _reach_sql(labels: str, steps: int, n: int | None) -> str:
    cap = f"order by step, node limit {n}" if n else ""
    hop = ", ".join(f"s{i} as materialized (select distinct node from (select node from s{i - 1} union all select e.b from s{i - 1} join e on e.a = s{i - 1}.node))" for i in range(1, steps + 1))
    every = " union all ".join(f"select {i} as step, node from s{i}" for i in range(steps + 1))
    return f"""with t as materialized {TYPED}, e as materialized (select src as a, dst as b from t where label in ({labels}) union select dst, src from t where label in ({labels})),
s0 as (select 'S0' as node), {hop} select cast(min(step) as int) as step, node from ({every}) group by node {cap}"""


@workload("tq2_reach_from_supplier", _reach_sql("'in_nation','in_region'", 10, 20))
def tq2_reach(spark, sf_dir, labels=("in_nation", "in_region"), max_steps=10, n=20):
    seed = table(spark, sf_dir, "supplier").where("s_suppkey = 0").select(F.concat(F.lit("S"), F.col("s_suppkey").cast("string")).alias("node"))
    return reach(typed_edges(spark, sf_dir), seed, list(labels), max_steps, n, directed=False)


_ALL = "'placed','contains','supplied_by','in_nation','in_region'"


@workload("tq2_reach_all_edges", _reach_sql(_ALL, 4, 20))
def tq2_reach_all(spark, sf_dir):
    """Over the whole labelled graph: 20 nodes are found after few steps, and the search stops there."""
    return tq2_reach(spark, sf_dir, labels=("placed", "contains", "supplied_by", "in_nation", "in_region"), max_steps=10, n=20)


@workload("tq2_all_within2", _reach_sql(_ALL, 2, None))
def tq2_all_within2(spark, sf_dir):
    return tq2_reach(spark, sf_dir, labels=("placed", "contains", "supplied_by", "in_nation", "in_region"), max_steps=2, n=None)


@workload("tq2_within3", _reach_sql("'in_nation','in_region'", 3, None))
def tq2_within3(spark, sf_dir):
    return tq2_reach(spark, sf_dir, max_steps=3, n=None)


@workload("tq3_parts_many_suppliers", "select l_partkey as part from lineitem group by 1 having count(distinct l_suppkey) >= 30")
def tq3_parts(spark, sf_dir, lo=30):
    line = table(spark, sf_dir, "lineitem")
    return threshold_query(cq(atom(line, {"l_partkey": "part", "l_suppkey": "supp"}, name="lineitem"), out=["part", "supp"]), ["part"], ["supp"], lo)


def customer_chain(spark, sf_dir, *out):
    orders, line = _t(spark, sf_dir, "orders", "lineitem")
    return cq(atom(orders, {"o_custkey": "cust", "o_orderkey": "order"}, name="orders"), atom(line, {"l_orderkey": "order", "l_partkey": "part"}, name="lineitem"), out=out)


for _st in ("auto", "from_key", "from_full", "early", "naive", "capped"):
    workload("tq3_customers_many_parts" + ("" if _st == "auto" else f"_{_st}"), "select o_custkey as cust from orders join lineitem on o_orderkey = l_orderkey group by 1 having count(distinct l_partkey) >= 40")(
        lambda s, d, st=_st: threshold_query(customer_chain(s, d, "cust", "part"), ["cust"], ["part"], 40, strategy=st)
    )


@workload("tq4_seeded_count", "select user_id from events where user_id = 7 group by 1 having count(*) >= 67")
def tq4_seeded(spark, sf_dir, user_id=7, lo=67):
    """One seed, rows counted: at most lo of its rows are read on."""
    rows = table(spark, sf_dir, "events").where(F.col("user_id") == user_id).select("user_id").limit(lo)
    return bounded_count(rows, ["user_id"], lo, distinct=False)


@workload("tq4_inline_seeds", "select user_id from events where user_id in (1, 2, 3, 5, 8, 13) group by 1 having count(*) >= 60")
def tq4_inline(spark, sf_dir):
    seeds = values(spark, [(i,) for i in (1, 2, 3, 5, 8, 13)], "user_id long")
    return bounded_count(table(spark, sf_dir, "events").join(seeds, "user_id").select("user_id", "event_id"), ["user_id"], 60)


@workload("tq4_all_users", "select user_id from events group by 1 having count(*) >= 67")
def tq4_all(spark, sf_dir, lo=67):
    return bounded_count(table(spark, sf_dir, "events").select("user_id"), ["user_id"], lo, distinct=False)


@workload("tq5_sparse_cells", "select user_id, event_type from events group by 1, 2 having count(*) between 1 and 7")
def tq5_inner(spark, sf_dir, hi=7):
    return bounded_count(table(spark, sf_dir, "events").select("user_id", "event_type"), ["user_id", "event_type"], 1, hi, distinct=False)


def _order_lines(spark, sf_dir):
    line, orders = _t(spark, sf_dir, "lineitem", "orders")
    p = cq(atom(line, {"l_orderkey": "order", "l_linenumber": "line", "l_partkey": "part", "l_suppkey": "supp", "l_quantity": "qty", "l_extendedprice": "price"}, name="lineitem"), out=["order", "line", "part", "supp", "qty", "price"])
    return p, orders.select(F.col("o_orderkey").alias("order"))


_FEW = 'select o_orderkey as "order" from orders left join (select distinct l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice from lineitem) on o_orderkey = l_orderkey group by 1 having count(l_orderkey) <= 1'


@workload("tq5_orders_few_lines", _FEW)
def tq5_orders(spark, sf_dir, hi=1):
    p, domain = _order_lines(spark, sf_dir)
    return threshold_query(p, ["order"], ["line", "part", "supp", "qty", "price"], 0, hi, domain)


@workload("tq5_orders_few_lines_union", _FEW)
def tq5_orders_union(spark, sf_dir, hi=1):
    p, domain = _order_lines(spark, sf_dir)
    return threshold_union(p, ["order"], ["line", "part", "supp", "qty", "price"], hi, domain)


@workload("tq5_orders_without_lines", 'select o_orderkey as "order" from orders where o_orderkey not in (select l_orderkey from lineitem)')
def tq5_none(spark, sf_dir):
    p, domain = _order_lines(spark, sf_dir)
    return threshold_query(p, ["order"], ["line"], 0, 0, domain)


@workload("tq5_nations_few_suppliers", "select n_nationkey as nation, n_name from nation left join supplier on n_nationkey = s_nationkey group by 1, 2 having count(distinct s_suppkey) <= 2")
def tq5_nations(spark, sf_dir, hi=2):
    nation, supplier = _t(spark, sf_dir, "nation", "supplier")
    p = cq(atom(supplier, {"s_nationkey": "nation", "s_suppkey": "supp"}, name="supplier"), out=["nation", "supp"])
    return threshold_query(p, ["nation"], ["supp"], 0, hi, nation.select(F.col("n_nationkey").alias("nation"), "n_name"))


@workload("tq_general_customer", """select o_custkey as cust, c_mktsegment as segment, n_name as nation_name from customer join orders on c_custkey = o_custkey join nation on n_nationkey = c_nationkey
where c_acctbal > 0 group by 1, 2, 3 having count(distinct o_orderkey) between 5 and 8""")
def tq_general_customer(spark, sf_dir, lo=5, hi=8):
    customer, orders, nation = _t(spark, sf_dir, "customer", "orders", "nation")
    p = cq(atom(orders, {"o_custkey": "cust", "o_orderkey": "order"}, name="orders"), out=["cust", "order"])
    q = cq(atom(customer, {"c_custkey": "cust", "c_mktsegment": "segment", "c_nationkey": "nk"}, F.col("c_acctbal") > 0, "customer"), atom(nation, {"n_nationkey": "nk", "n_name": "nation_name"}, name="nation"), out=["cust", "segment", "nation_name"])
    return threshold_query(p, ["cust"], ["order"], lo, hi, q)


@workload("tq_disconnected_gate", "select r_regionkey as region, r_name from region where (select count(distinct n_nationkey) from nation) between 20 and 30")
def tq_disconnected(spark, sf_dir):
    """p uses no key: one global test opens or closes the domain."""
    region, nation = _t(spark, sf_dir, "region", "nation")
    p = cq(atom(nation, {"n_nationkey": "nation"}, name="nation"), out=["nation"])
    return threshold_query(p, ["region"], ["nation"], 20, 30, region.select(F.col("r_regionkey").alias("region"), "r_name"))


@workload("tq_several_quantifiers", """select o_custkey as cust from orders join lineitem on o_orderkey = l_orderkey group by 1 having count(distinct l_partkey) >= 40
intersect select o_custkey from orders group by 1 having count(distinct o_orderkey) between 8 and 14""")
def tq_several(spark, sf_dir):
    orders = table(spark, sf_dir, "orders")
    few = cq(atom(orders, {"o_custkey": "cust", "o_orderkey": "order"}, name="orders"), out=["cust", "order"])
    return threshold_all([threshold_query(customer_chain(spark, sf_dir, "cust", "part"), ["cust"], ["part"], 40), threshold_query(few, ["cust"], ["order"], 8, 14)], ["cust"])


@workload("rpq_supplier_region", f"""with t as materialized {TYPED} select distinct a.src, c.dst from t a join t b on a.dst = b.src join t c on b.dst = c.src where a.label = 'supplied_by' and b.label = 'in_nation' and c.label = 'in_region'
union select distinct a.src, b.dst from t a join t b on a.dst = b.src where a.label = 'supplied_by' and b.label = 'in_nation'""")
def rpq_supplier_region(spark, sf_dir):
    """supplied_by / in_nation / in_region{0,1} as a path automaton."""
    e = typed_edges(spark, sf_dir).where(F.col("label").isin("supplied_by", "in_nation", "in_region"))
    return path_pairs(e, label("supplied_by") / label("in_nation") / label("in_region").repeat(0, 1))


@workload("join_label_alt", f"with t as materialized {TYPED} select src as node from t where label in ('in_nation', 'placed') group by 1 having count(distinct dst) >= 12")
def join_label_alt(spark, sf_dir):
    return bounded_count(typed_edges(spark, sf_dir).where(F.col("label").isin("in_nation", "placed")).select(F.col("src").alias("node"), "dst"), ["node"], 12)


@workload("path_atom_in_cq", f"""with t as materialized {TYPED}, r as (select distinct a.src, c.dst from t a join t b on a.dst = b.src join t c on b.dst = c.src where a.label = 'contains' and b.label = 'supplied_by' and c.label = 'in_nation')
select p.src as cust from t p join r on p.dst = r.src where p.label = 'placed' group by 1 having count(distinct r.dst) >= 20""")
def path_atom_in_cq(spark, sf_dir):
    """Customers whose orders reach 20 or more supplier nations; the path is one atom of the query."""
    from ..model.query import PathAtom

    e = typed_edges(spark, sf_dir, distinct=False)
    q = cq(atom(e, {"src": "cust", "dst": "order"}, F.col("label") == "placed", "placed"), out=["cust", "order"])
    return path_threshold(q, PathAtom(e, label("contains") / label("supplied_by") / label("in_nation"), "order", "nation"), ["cust"], 20)
