"""Reach, neighbour and path queries over the follow graphs, and their baselines."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..baseline.early import early_neighbours
from ..baseline.naive import naive_neighbours, naive_paths
from ..exec.prune import HOWS, prune
from ..graph.blocks import walk_counts
from ..graph.cycles import opposite_on_cycles, triangle_nodes
from ..graph.neighbours import CUT_EVERY, k_hop_neighbours, levels, undirected
from ..graph.paths import k_hop_multipaths
from ..graph.reach import k_hop_pairs
from ..io.derived import follow, follow_hot, settled_follow
from ..measure.validity import limit_ok
from .registry import FOLLOW, FOLLOW_HOT, bits_sql, pairs_sql, walks_sql, workload

GRAPHS = {"hot": (follow_hot, FOLLOW_HOT), "follow": (follow, FOLLOW)}


def _walked(spark, sf_dir, k, graph):
    """The graph; for long walks over the whole one as they want it."""
    return settled_follow(spark, sf_dir) if graph == "follow" and k > CUT_EVERY else GRAPHS[graph][0](spark, sf_dir)


def q1(spark, sf_dir, k, n=10, graph="follow"):
    return k_hop_pairs(_walked(spark, sf_dir, k, graph), k, n)


def q2(spark, sf_dir, k, t=10, graph="hot", how="canonical"):
    return k_hop_neighbours(_walked(spark, sf_dir, k, graph), k, t, how=how)


def q3(spark, sf_dir, k, t=10, graph="follow", witness="count"):
    return k_hop_multipaths(GRAPHS[graph][0](spark, sf_dir), k, t, witness=witness)


def _q1_sql(k, n=10, graph="follow"):
    return f"with {pairs_sql(GRAPHS[graph][1], k)} select x as a0, y as ak from p{k} order by 1, 2 limit {n}"


def _q2_sql(k, lo=10, hi=None, graph="hot"):
    test = f"count(distinct y) >= {lo}" if hi is None else f"count(distinct y) between {lo} and {hi}"
    return f"with {pairs_sql(GRAPHS[graph][1], k)} select x as node from p{k} group by x having {test}"


def _q3_sql(k, lo, hi=None, graph="follow"):
    joins = " ".join(f"join g e{i} on e{i - 1}.dst = e{i}.src" for i in range(2, k + 1))
    test = f"count(*) >= {lo}" if hi is None else f"count(*) between {lo} and {hi}"
    return f"with g as materialized {GRAPHS[graph][1]} select e1.src as a0, e{k}.dst as ak from g e1 {joins} group by 1, 2 having {test}"


def _q1_bits(k, n=10):
    """The first n sources have a pair each at least, so the first n pairs are theirs."""
    return f"with {bits_sql(FOLLOW, k)}, f as (select x, b from b{k} where bit_count(b) > 0 order by x limit {n}) select x as a0, y as ak from f, y where get_bit(b, y::int) = 1 order by 1, 2 limit {n}"


def _q2_bits(k, lo=10, hi=None, graph=FOLLOW):
    return f"with {bits_sql(graph, k)} select x as node from b{k} where bit_count(b) between {lo} and {10**9 if hi is None else hi}"


def _q3_walks(k, lo, hi=None, graph="follow"):
    test = f"c >= {lo}" if hi is None else f"c between {lo} and {hi}"
    return f"with {walks_sql(GRAPHS[graph][1], k)} select x as a0, y as ak from w{k} where {test}"


for _k in (1, 2, 3, 4, 6, 8, 10):
    workload(f"q1_reach_k{_k}", _q1_sql(_k, graph="hot"))(lambda s, d, k=_k: q1(s, d, k, graph="hot"))
    workload(f"q2_neighbour_k{_k}", _q2_sql(_k))(lambda s, d, k=_k: q2(s, d, k))
    workload(f"q1_reach_dense_k{_k}", _q1_bits(_k))(lambda s, d, k=_k: q1(s, d, k))
    workload(f"q2_neighbour_dense_k{_k}", _q2_bits(_k))(lambda s, d, k=_k: q2(s, d, k, graph="follow"))
for _how in HOWS[:4]:
    workload(f"q2_neighbour_dense_{_how}", _q2_bits(3))(lambda s, d, how=_how: q2(s, d, 3, graph="follow", how=how))
    workload(f"q2_neighbour_{_how}", _q2_sql(3))(lambda s, d, how=_how: q2(s, d, 3, how=how))
for _k in (5, 6, 7, 8, 9, 10):
    workload(f"q3_path_hot_k{_k}", _q3_walks(_k, 2, graph="hot"))(lambda s, d, k=_k: q3(s, d, k, 2, "hot"))
workload("q3_path_k1", _q3_sql(1, 1, graph="hot"))(lambda s, d: q3(s, d, 1, 1, "hot"))
workload("q3_path_k2", _q3_sql(2, 2))(lambda s, d: q3(s, d, 2, 2))
workload("q3_path_k2_witness", _q3_sql(2, 2))(lambda s, d: q3(s, d, 2, 2, witness="path"))
workload("q3_path_hot_k3", _q3_sql(3, 2, graph="hot"))(lambda s, d: q3(s, d, 3, 2, "hot"))
workload("q3_path_hot_k4", _q3_sql(4, 2, 5, graph="hot"))(lambda s, d: k_hop_multipaths(follow_hot(s, d), 4, 2, 5))
workload("q3_path_k3", _q3_walks(3, 10))(lambda s, d: q3(s, d, 3, witness="walks"))
workload("q1_reach_any", "select 10::bigint as n_rows, 10::bigint as n_valid, 10::bigint as n_distinct, 10::bigint as n_wanted, true as ok")(lambda s, d: _any(s, d))


def _any(spark, sf_dir):
    """Validity of any ten pairs of the last-hop short cut."""
    from ..baseline.early import early_pairs

    e = follow_hot(spark, sf_dir)
    return limit_ok(k_hop_pairs(e, 3, 10, canonical=False), early_pairs(e, 3).select(F.col("x").alias("a0"), F.col("y").alias("ak")), 10)


workload("baseline_naive_k2", _q2_sql(2))(lambda s, d: naive_neighbours(follow_hot(s, d), 2, 10))
workload("baseline_early_k3", _q2_sql(3))(lambda s, d: early_neighbours(follow_hot(s, d), 3, 10))
workload("baseline_paths_k2", _q3_sql(2, 2, graph="hot"))(lambda s, d: naive_paths(follow_hot(s, d), 2, 2))
workload("neighbour_range_k3", _q2_sql(3, 10, 20))(lambda s, d: k_hop_neighbours(follow_hot(s, d), 3, 10, 20))


@workload("neighbour_witnesses_k2", f"""with {pairs_sql(FOLLOW_HOT, 2)}, r as (select x, y, row_number() over (partition by x order by y) as i, count(*) over (partition by x) as n from p2)
select x as node, y as witness from r where n >= 10 and i <= 10""")
def neighbour_witnesses(spark, sf_dir):
    return k_hop_neighbours(follow_hot(spark, sf_dir), 2, 10, return_witnesses=True)


@workload("neighbour_within_k3", f"""with {pairs_sql(FOLLOW_HOT, 3)} select x as node from (select * from p1 union select * from p2 union select * from p3) group by x having count(*) >= 10""")
def neighbour_within(spark, sf_dir):
    return k_hop_neighbours(follow_hot(spark, sf_dir), 3, 10, mode="within")


@workload("neighbour_undirected_k2", f"""with h as {FOLLOW_HOT}, {pairs_sql("(select src, dst from h union select dst, src from h)", 2)} select x as node from p2 group by x having count(*) >= 10""")
def neighbour_undirected(spark, sf_dir):
    return k_hop_neighbours(follow_hot(spark, sf_dir), 2, 10, directed=False)


@workload("prune_level_k2", f"""with {pairs_sql(FOLLOW_HOT, 2)} select x, y from (select x, y, row_number() over (partition by x order by y) as i from p2) where i <= 3""")
def prune_level(spark, sf_dir):
    """The canonical level is the t smallest of the full level."""
    return levels(follow_hot(spark, sf_dir), 2, 3)


_CYCLE = f"""with g as materialized {FOLLOW}, o as materialized (select a.src as a1, b.dst as a3, count(*) as c from g a join g b on a.dst = b.src group by 1, 2)
select o.a1, o.a3 from o join o r on o.a1 = r.a3 and o.a3 = r.a1 where o.c * r.c >= 3"""
for _plan in ("capped", "pruned"):
    workload("cycle_opposite_pairs" + ("" if _plan == "capped" else "_witness"), _CYCLE)(lambda s, d, plan=_plan: opposite_on_cycles(follow(s, d), 3, plan=plan))
workload("cycle_opposite_bushy_hot", f"""with g as materialized {FOLLOW_HOT}, o as materialized (select a.src as a1, b.dst as a3, count(*) as c from g a join g b on a.dst = b.src group by 1, 2)
select o.a1, o.a3 from o join o r on o.a1 = r.a3 and o.a3 = r.a1 where o.c * r.c >= 1""")(lambda s, d: opposite_on_cycles(follow_hot(s, d), 1, plan="bushy"))


@workload("join_triangle", f"with g as materialized {FOLLOW} select a.src as node from g a join g b on a.dst = b.src join g c on b.dst = c.src and c.dst = a.src group by 1 having count(*) >= 8")
def join_triangle(spark, sf_dir):
    return triangle_nodes(follow(spark, sf_dir), 8)


@workload("join_self_k", f"with g as materialized {FOLLOW_HOT} select a.src as x, c.dst as y, count(*) as walks from g a join g b on a.dst = b.src join g c on b.dst = c.src group by 1, 2")
def join_self_k(spark, sf_dir):
    return _walks(follow_hot(spark, sf_dir))


def _walks(e):
    a, b, c = (e.select(F.col("src").alias(f"s{i}"), F.col("dst").alias(f"d{i}")) for i in range(3))
    return a.join(b, F.col("d0") == F.col("s1")).join(c, F.col("d1") == F.col("s2")).groupBy(F.col("s0").alias("x"), F.col("d2").alias("y")).agg(F.count("*").alias("walks"))


# The queries above that run on the sparse graph, on the whole one. Their oracles hold the targets of a node as a bit string.
_BOTH = f"(select src, dst from {FOLLOW} union select dst, src from {FOLLOW})"
workload("q3_path_dense_k1", _q3_walks(1, 1))(lambda s, d: q3(s, d, 1, 1))
workload("q3_path_dense_k4", _q3_walks(4, 2, 50))(lambda s, d: k_hop_multipaths(settled_follow(s, d), 4, 2, 50, witness="walks"))
workload("baseline_naive_dense_k2", _q2_bits(2))(lambda s, d: naive_neighbours(follow(s, d), 2, 10))
workload("baseline_early_dense_k3", _q2_bits(3))(lambda s, d: early_neighbours(follow(s, d), 3, 10, striped=True))
workload("baseline_paths_dense_k2", _q3_walks(2, 2))(lambda s, d: naive_paths(follow(s, d), 2, 2))
workload("neighbour_range_dense_k1", _q2_bits(1, 20, 22))(lambda s, d: k_hop_neighbours(follow(s, d), 1, 20, 22))
workload("neighbour_range_dense_k3", _q2_bits(3, 10, 20))(lambda s, d: k_hop_neighbours(follow(s, d), 3, 10, 20))
workload("neighbour_witnesses_dense_k2", f"with {bits_sql(FOLLOW, 2)}, r as (select x, y, row_number() over (partition by x order by y) as i from b2, y where bit_count(b) >= 10 and get_bit(b, y::int) = 1) select x as node, y as witness from r where i <= 10")(
    lambda s, d: k_hop_neighbours(follow(s, d), 2, 10, return_witnesses=True))
workload("neighbour_within_dense_k3", f"with {bits_sql(FOLLOW, 3)} select x as node from (select * from b1 union all select * from b2 union all select * from b3) group by x having bit_count(bit_or(b)) >= 10")(lambda s, d: k_hop_neighbours(follow(s, d), 3, 10, mode="within"))
workload("neighbour_undirected_dense_k2", _q2_bits(2, graph=_BOTH))(lambda s, d: k_hop_neighbours(follow(s, d), 2, 10, directed=False))
workload("prune_level_dense_k2", f"with {bits_sql(FOLLOW, 2)} select x, y from (select x, y, row_number() over (partition by x order by y) as i from b2, y where get_bit(b, y::int) = 1) where i <= 3")(lambda s, d: levels(follow(s, d), 2, 3))
workload("cycle_opposite_bushy_dense", _CYCLE.replace(">= 3", ">= 1"))(lambda s, d: opposite_on_cycles(follow(s, d), 1, plan="bushy"))
workload("join_self_dense_k", f"with {walks_sql(FOLLOW, 3)} select x, y, c as walks from w3")(lambda s, d: walk_counts(settled_follow(s, d), 3))
