"""Measures as queries: the paper's tables in shape, and what pruning does to intermediate sizes."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..baseline.early import early_neighbours, early_pairs
from ..baseline.naive import naive_neighbours, naive_paths
from ..gen.graphs import preferential_attachment
from ..graph.neighbours import k_hop_neighbours, list_neighbours
from ..graph.paths import k_hop_multipaths
from ..graph.reach import k_hop_pairs
from ..io.derived import follow, follow_hot, numbered, settled_follow
from ..io.sources import edge_set, table
from ..measure import bounds, growth, intermediates, timing, uniformity
from ..model.query import ThresholdQuery, atom, cq
from ..plan.hypergraph import analyse
from ..plan.compile import to_df
from ..plan.planner import plan_full, plan_threshold
from .querylog import HISTOGRAM_SQL, event_log, limits, profile, threshold_histogram
from .registry import FOLLOW, FOLLOW_HOT, bits_sql, pairs_sql, workload
from .tpch import chain3

workload("threshold_histogram", HISTOGRAM_SQL)(threshold_histogram)

_ASKED = "(select event_id % 5 as form, cast(json_extract_string(props, '$.k') as bigint) as k from events where event_type is not null and event_id is not null and json_extract_string(props, '$.k') is not null)"


@workload("query_log_profile", f"""select count(*) as queries, count(*) filter (form < 3) as with_limit, count(*) filter (form = 2) as with_limit_and_order, count(*) filter (form in (0, 2, 3)) as non_trivial,
count(*) filter (form in (0, 2)) as non_trivial_with_limit, count(*) filter (form = 2) as non_trivial_with_limit_and_order from {_ASKED}""")
def query_log_profile(spark, sf_dir):
    return profile(event_log(spark, sf_dir))


@workload("query_log_limits", f"select k as threshold, count(*) as n, floor(log10(greatest(k, 1)))::int as decade from {_ASKED} where form < 3 group by 1")
def query_log_limits(spark, sf_dir):
    return limits(event_log(spark, sf_dir))


@workload("measure_level_rows", f"""with {pairs_sql(FOLLOW_HOT, 3)}, c as (select 1 as k, x, count(*) as n from p1 group by x union all select 2, x, count(*) from p2 group by x union all select 3, x, count(*) from p3 group by x)
select k, sum(least(n, 10))::bigint as pruned_rows, sum(n)::bigint as early_rows from c group by k""")
def measure_level_rows(spark, sf_dir):
    """Rows of the pruned and of the full level for each number of hops."""
    return intermediates.level_rows(follow_hot(spark, sf_dir), 3, 10)


def _bounds_sql(k, t, ctes, level):
    """Candidates of a hop: each edge offers what its target kept, t at most."""
    each = " union all ".join(
        f"select {i} as k, (select sum(least(p.n, {t})) from g join n{i - 1} p on g.dst = p.x)::bigint as candidates, (select count(*) from g) * {t} as candidate_bound, (select sum(least(n, {t})) from n{i})::bigint as level_rows, (select count(distinct src) from g) * {t} as level_bound"
        for i in range(2, k + 1)
    )
    return f"with {ctes}, {', '.join(f'n{i} as ({level(i)})' for i in range(1, k + 1))}, r as ({each}) select *, candidates <= candidate_bound and level_rows <= level_bound as ok from r"


_BITS = lambda i: f"select x, bit_count(b)::bigint as n from b{i}"


@workload("measure_bounds", _bounds_sql(3, 10, pairs_sql(FOLLOW_HOT, 3), lambda i: f"select x, count(*) as n from p{i} group by x"))
def measure_bounds(spark, sf_dir):
    return bounds.check(follow_hot(spark, sf_dir), 3, 10)


@workload("measure_by_threshold", f"""with {pairs_sql(FOLLOW_HOT, 2)}, c as (select x, count(*) as n from p2 group by x) select t.t, sum(least(n, t.t))::bigint as rows from c, (values (1), (2), (5), (10), (20)) t(t) group by 1""")
def measure_by_threshold(spark, sf_dir):
    return growth.by_threshold(follow_hot(spark, sf_dir), 2, [1, 2, 5, 10, 20])


@workload("measure_plan_profile")
def measure_plan_profile(spark, sf_dir):
    """Rows of every node of the pruned plan of a 3-hop chain."""
    return _plan_profile(spark, follow_hot(spark, sf_dir))


def _plan_profile(spark, e, lists=False):
    hop = lambda a, b: atom(e, {"src": a, "dst": b}, name="E")
    tq = ThresholdQuery(cq(hop("a0", "a1"), hop("a1", "a2"), hop("a2", "a3"), out=["a0", "a3"]), ("a0",), ("a3",), 10)
    return intermediates.profile(spark, plan_threshold(tq), lists)


@workload("measure_widths", f"""with {pairs_sql(FOLLOW_HOT, 3)}, w as (select * from (values ('chain', true, 3, 2, 1), ('cycle', false, 4, 3, 2), ('star', true, 4, 2, 1), ('triangle', false, 3, 3, 2)) v(query, acyclic, width, projection_width, tree_width)),
n as (select 'chain' as query, count(*) as keys from (select distinct x from p3) union all select 'cycle', count(*) from (select distinct a.src, b.dst from g z join g a on z.dst = a.src join g b on a.dst = b.src join g c on b.dst = c.src and c.dst = z.src)
union all select 'star', count(distinct dst) from g union all select 'triangle', count(distinct a.src) from g a join g b on a.dst = b.src join g c on b.dst = c.src and c.dst = a.src) select w.*, keys from w join n using (query)""")
def measure_widths(spark, sf_dir):
    """Widths of the example queries, with all outputs kept and with the key only, and the keys that they have on the sparse graph."""
    shapes = {
        "chain": ([("a0", "a1"), ("a1", "a2"), ("a2", "a3")], ("a0", "a3"), ("a0",)),
        "cycle": ([("a0", "a1"), ("a1", "a2"), ("a2", "a3"), ("a3", "a0")], ("a0", "a1", "a2", "a3"), ("a1", "a3")),
        "star": ([("c", "x"), ("c", "y"), ("c", "z")], ("x", "y", "z"), ("x",)),
        "triangle": ([("a", "b"), ("b", "c"), ("c", "a")], ("a", "b", "c"), ("a",)),
    }
    g, result = follow_hot(spark, sf_dir), None
    for name, (e, out, key) in shapes.items():
        w = analyse(e, out, key)
        q = cq(*(atom(g, {"src": a, "dst": b}, name="E") for a, b in e), out=key)
        facts = {"query": name, "acyclic": w.acyclic, "width": w.width, "projection_width": w.projection_width, "tree_width": w.tree_width}
        row = to_df(plan_full(q, key, (), "early")).agg(F.count("*").alias("keys")).select(*[F.lit(v).alias(k) for k, v in facts.items()], "keys")
        result = row if result is None else result.unionByName(row)
    return result


@workload("measure_uniformity", "select 1000::bigint as draws, count(*) as answers, true as uniform from (select distinct o_orderkey, l_suppkey from orders join lineitem on o_orderkey = l_orderkey where o_custkey = 1)")
def measure_uniformity(spark, sf_dir):
    """1,000 draws of one customer's answers against equal shares: no surprise at 0.001."""
    from ..modes.sample import join_reduced, sample_answers

    q = chain3(spark, sf_dir)
    one = cq(*(a if a.name != "orders" else atom(a.df.where("o_custkey = 1"), dict(a.binding), name="orders") for a in q.atoms), out=q.out)
    got = uniformity.chi_square(sample_answers(one, 1000, 3), join_reduced(one))
    return got.select("draws", "answers", (F.abs("score") < 3.3).alias("uniform"))


@workload("measure_equivalence", "select strategy, count(*) as answers, 0::bigint as only_here, 0::bigint as only_there from (select o_custkey from orders join lineitem on o_orderkey = l_orderkey group by 1 having count(distinct l_partkey) >= 40), (values ('from_key'), ('from_full'), ('early'), ('capped')) s(strategy) group by 1")
def measure_equivalence(spark, sf_dir):
    """Answers of each strategy, and what it and the naive plan have alone."""
    from ..engine import threshold_query
    from ..measure.equivalence import symmetric_difference
    from .graphlike import customer_chain

    run = lambda how: threshold_query(customer_chain(spark, sf_dir, "cust", "part"), ["cust"], ["part"], 40, strategy=how)
    naive, out = run("naive"), None
    for how in ("from_key", "from_full", "early", "capped"):
        alone = symmetric_difference(run(how), naive).agg(F.count(F.when(F.col("side") == "left", 1)).alias("only_here"), F.count(F.when(F.col("side") == "right", 1)).alias("only_there"))
        row = run(how).agg(F.count("*").alias("answers")).crossJoin(alone).select(F.lit(how).alias("strategy"), "answers", "only_here", "only_there")
        out = row if out is None else out.unionByName(row)
    return out


@workload("measure_growth", f"""with {pairs_sql(FOLLOW_HOT, 4)}, c as ({" union all ".join(f"select {k} as k, x, count(*) as n from p{k} group by x" for k in (1, 2, 3, 4))}),
r as (select k, sum(n) as early, sum(least(n, 10)) as pruned from c group by k)
select m.method, round(regr_slope(m.v, k), 6) as linear, round(exp(regr_slope(ln(m.v), k)), 6) as factor from r, lateral (values ('early', early), ('pruned', pruned)) m(method, v) group by 1""")
def measure_growth(spark, sf_dir):
    """How the rows of the full and the pruned level grow with the hops: straight slope and factor a hop."""
    rows = intermediates.level_rows(follow_hot(spark, sf_dir), 4, 10).collect()
    fits = {m: growth.fit([(r["k"], float(r[f"{m}_rows"])) for r in rows]) for m in ("early", "pruned")}
    return spark.createDataFrame([(m, round(f["linear"], 6), round(f["factor"], 6)) for m, f in fits.items()], "method string, linear double, factor double")


@workload("measure_exchanges", "select k::int as k, true as linear_in_hops from range(1, 5) t(k)")
def measure_exchanges(spark, sf_dir):
    """Shuffles of the pruned plan: each hop adds the same few."""
    from ..measure.spark_metrics import exchanges

    e = follow_hot(spark, sf_dir)
    n = [exchanges(k_hop_neighbours(e, k, 10)) for k in range(1, 6)]
    steps = [b - a for a, b in zip(n, n[1:])]
    return spark.createDataFrame([(k, step <= steps[0] + 1) for k, step in enumerate(steps, 1)], "k int, linear_in_hops boolean")


@workload("hub_worst_case", """with l as (select l_partkey, l_suppkey from orders join lineitem on o_orderkey = l_orderkey where o_custkey = 1), c as (select 1 + count(distinct l_partkey) as p, 1 + count(distinct l_suppkey) as s from l)
select 3::int as k, (p * least(s, 10))::bigint as pruned_rows, (p * s)::bigint as early_rows from c""")
def hub_worst_case(spark, sf_dir, cust=1, t=10):
    """Quadratic without pruning, linear with it: a customer as hub, with a loop; its parts point to it, and it to their suppliers."""
    lines = table(spark, sf_dir, "orders").where(F.col("o_custkey") == cust).join(table(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    node = lambda letter, key: F.concat(F.lit(letter), F.col(key).cast("string"))
    spokes = lines.select(F.explode(F.array(F.struct(node("P", "l_partkey").alias("src"), F.lit("hub").alias("dst")), F.struct(F.lit("hub").alias("src"), node("S", "l_suppkey").alias("dst")))).alias("e")).select("e.*")
    loop = spark.range(1).select(F.lit("hub").alias("src"), F.lit("hub").alias("dst"))
    return intermediates.level_rows(edge_set(spokes.unionByName(loop)), 3, t).where("k = 3")


@workload("generated_neighbours_k3")
def generated_neighbours(spark, sf_dir, m0=10):
    """On a generated graph that the customers join one by one."""
    return list_neighbours(preferential_attachment(spark, 0, m0, 1, nodes=numbered(table(spark, sf_dir, "customer"), "c_custkey")), 3, 10)


def q1_methods(graph, k, t=10):
    return {"naive": lambda: early_pairs(graph, k).orderBy("x", "y").limit(t), "pruned": lambda: k_hop_pairs(graph, k, t, canonical=False)}


def q2_methods(graph, k, t=10):
    return {"naive": lambda: naive_neighbours(graph, k, t), "early": lambda: early_neighbours(graph, k, t), "pruned": lambda: k_hop_neighbours(graph, k, t)}


def q3_methods(graph, k, t=10):
    return {"naive": lambda: naive_paths(graph, k, t), "pruned": lambda: k_hop_multipaths(graph, k, t)}


def table1(spark, graph, ks=(1, 2, 3, 4), t=10, timeout_s=60.0, methods=q2_methods):
    """(k, method, ms, rows, timed_out) of a query's methods. What timed out is not tried for more hops: it has timed out there too."""
    out, late = [], set()
    for k in ks:
        for name, fn in methods(graph, k, t).items():
            got = {"ms": None, "rows": None, "timed_out": True} if name in late else timing.run(fn, 1, timeout_s)
            if got["timed_out"]:
                late.add(name)
            out.append((k, name, got["ms"], got["rows"], got["timed_out"]))
    return spark.createDataFrame(out, "k int, method string, ms double, rows long, timed_out boolean")


def table2(spark, grid=((5, 100), (5, 1000), (10, 1000), (20, 1000)), k=3, t=10, timeout_s=60.0):
    """(m0, n, method, ms, rows, timed_out) over generated graphs; measure.speedup.table gives the ratios."""
    from ..io.sinks import cut_lineage

    out, late = [], set()
    for m0, n in sorted(grid):
        g = cut_lineage(preferential_attachment(spark, n, m0, 1))
        for name, fn in (("early", lambda: early_neighbours(g, k, t)), ("pruned", lambda: k_hop_neighbours(g, k, t))):
            got = {"ms": None, "rows": None, "timed_out": True} if (m0, name) in late else timing.run(fn, 1, timeout_s)
            if got["timed_out"]:
                late.add((m0, name))
            out.append((m0, n, name, got["ms"], got["rows"], got["timed_out"]))
    return spark.createDataFrame(out, "m0 int, n long, method string, ms double, rows long, timed_out boolean")


#: The surveyed grid, trimmed by time.
GRID = tuple((m0, n) for m0 in (5, 10, 15, 20, 25) for n in (32, 100, 316, 1000, 3200, 10_000, 32_000))


@workload("table1_shape")
def table1_shape(spark, sf_dir):
    from ..io.sinks import cut_lineage

    return table1(spark, cut_lineage(follow_hot(spark, sf_dir)), (1, 2, 3))


@workload("table2_shape")
def table2_shape(spark, sf_dir):
    from ..measure import speedup

    return speedup.table(table2(spark, ((5, 100), (10, 316)), timeout_s=30.0), ["m0", "n"])


# On the whole graph and the surveyed grid.
workload("measure_level_rows_dense", f"with {bits_sql(FOLLOW, 3)} " + " union all ".join(f"select {i} as k, sum(least(n, 10))::bigint as pruned_rows, sum(n)::bigint as early_rows from ({_BITS(i)})" for i in (1, 2, 3)))(lambda s, d: intermediates.level_rows(settled_follow(s, d), 3, 10, striped=True))
workload("measure_bounds_dense", _bounds_sql(3, 10, bits_sql(FOLLOW, 3), _BITS))(lambda s, d: bounds.check(follow(s, d), 3, 10))
workload("measure_by_threshold_dense", f"with {bits_sql(FOLLOW, 2)} select t.t, sum(least(n, t.t))::bigint as rows from ({_BITS(2)}), (values (1), (2), (5), (10), (20)) t(t) group by 1")(lambda s, d: growth.by_threshold(follow(s, d), 2, [1, 2, 5, 10, 20]))
workload("measure_plan_profile_dense")(lambda s, d: _plan_profile(s, settled_follow(s, d), lists=True))


def _on_follow(spark, sf_dir, methods, ks, timeout_s=20.0):
    from ..io.sinks import cut_lineage

    return table1(spark, cut_lineage(follow(spark, sf_dir)), ks, timeout_s=timeout_s, methods=methods)


def _on_generated(spark, methods, ks, timeout_s=20.0):
    from ..io.sinks import cut_lineage

    return table1(spark, cut_lineage(preferential_attachment(spark, 3000, 10, 1)), ks, timeout_s=timeout_s, methods=methods)


# Running times of all methods on the whole graph and on a generated one; the rows are times, so there is no oracle.
for _q, _m, _ks in (("q1", q1_methods, (1, 2, 3, 4, 6)), ("q2", q2_methods, (1, 2, 3, 4, 6)), ("q3", q3_methods, (1, 2, 3))):
    _of = "" if _q == "q2" else f"_{_q}"
    workload(f"table1{_of}_dense")(lambda s, d, m=_m, ks=_ks: _on_follow(s, d, m, ks))
    workload(f"table1{_of}_generated")(lambda s, d, m=_m, ks=_ks: _on_generated(s, m, ks))


@workload("table2_grid")
def table2_grid(spark, sf_dir):
    from ..measure import speedup

    return speedup.table(table2(spark, GRID, timeout_s=20.0), ["m0", "n"])
