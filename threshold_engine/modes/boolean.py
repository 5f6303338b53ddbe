"""Does a query have an answer?"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..exec.semijoin import reduce_upwards
from ..io.sinks import cut_lineage
from ..model.query import ConjunctiveQuery, atom, cq
from ..plan.compile import to_df
from ..plan.hypergraph import join_tree
from ..plan.planner import plan_pruned


def exists(q: ConjunctiveQuery, strategy: str = "auto") -> DataFrame:
    """One row with `answer`. semijoin: bottom-up semi-joins (acyclic queries only); decompose: pruned elimination."""
    tree = join_tree([a.variables for a in q.atoms])
    if strategy == "semijoin" and tree is None:
        raise ValueError("semi-joins alone decide acyclic queries only")
    if tree is not None and strategy in ("auto", "semijoin"):
        parent: list[int | None] = [None] * len(q.atoms)
        for i, p in tree:
            parent[i] = p
        top = reduce_upwards([a.frame() for a in q.atoms], parent, [i for i, _ in tree])[tree[-1][0]]
    else:
        top = to_df(plan_pruned(q, (), q.variables, 1))
    return top.limit(1).agg((F.count("*") > 0).alias("answer"))


def clique(edges: DataFrame, k: int) -> ConjunctiveQuery:
    """Is there a set of k nodes with all edges from smaller to larger: the hard case, whose width grows with k."""
    e = edges.where("src < dst")
    return cq(*(atom(e, {"src": f"v{i}", "dst": f"v{j}"}, name="E") for i, j in combinations(range(k), 2)), out=[f"v{i}" for i in range(k)])


def has_clique(edges: DataFrame, k: int) -> DataFrame:
    """One row with `answer`: exists(clique(edges, k)) for k nodes of two or more, without the join of all edges of a node.

    Edges are turned from the end of lower degree to the other, so no list of a node's targets is longer than the square root
    of twice their number. A row is a part of a clique: its last node, and the nodes that all of it leads to.
    """
    e = cut_lineage(edges.where("src < dst").select("src", "dst").distinct(), alone=True)
    degree = e.select(F.explode(F.array("src", "dst")).alias("node")).groupBy("node").agg(F.count("*").alias("n"))
    end = lambda side: degree.select(F.col("node").alias(side), F.struct("n", "node").alias(f"_{side}"))
    turned = e.join(end("src"), "src").join(end("dst"), "dst").select(F.least("_src", "_dst").alias("a"), F.greatest("_src", "_dst").alias("b"))
    lists = turned.groupBy(F.col("a.node").alias("node")).agg(F.array_sort(F.collect_list("b")).alias("out"))
    lists = cut_lineage(lists.select("node", F.transform("out", lambda b: b["node"]).alias("out")), alone=True)
    rows = lists.select(F.col("out").alias("then"))
    for have in range(2, k):
        rows = rows.where(F.size("then") > k - have).select(F.posexplode("then").alias("i", "node"), "then")
        rows = rows.select("node", F.slice("then", F.col("i") + 2, F.size("then")).alias("then")).where(F.size("then") >= k - have)
        rows = rows.join(lists, "node").select(F.array_intersect("then", "out").alias("then")).where(F.size("then") >= k - have)
    return rows.limit(1).agg((F.count("*") > 0).alias("answer"))


def one_row(spark: SparkSession, **values) -> DataFrame:
    return spark.range(1).select(*[F.lit(v).alias(k) for k, v in values.items()])
