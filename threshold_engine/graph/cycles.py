"""Opposite nodes of many 4-cycles, triangles."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..exec.bounded_count import bounded_count
from ..exec.prune import prune
from ..plan.threshold import witness_bound


def _two_paths(edges: DataFrame, a: str, m: str, b: str) -> DataFrame:
    x, y = edges.select(F.col("src").alias(a), F.col("dst").alias(m)), edges.select(F.col("src").alias(m), F.col("dst").alias(b))
    return x.join(y, m)


def opposite_on_cycles(edges: DataFrame, lo: int, hi: int | None = None, plan: str = "capped") -> DataFrame:
    """Pairs (a1, a3) with lo to hi cycles a0 -> a1 -> a2 -> a3 -> a0.

    pruned: both 2-paths keep t middle nodes a pair before they meet. capped: counts in place of the middle nodes.
    bushy: the unpruned plan, which meets all four nodes at once.
    """
    t = witness_bound(lo, hi)
    out = _two_paths(edges, "a1", "a2", "a3")
    # the way back is the way out with its ends changed over
    turned = lambda df, **names: df.select(F.col("a3").alias("a1"), F.col("a1").alias("a3"), *[F.col(o).alias(n) for n, o in names.items()])
    if plan == "bushy":
        back = turned(out, a0="a2")
        return bounded_count(out.join(back, ["a1", "a3"]).select("a1", "a3", "a0", "a2"), ["a1", "a3"], lo, hi)
    if plan == "capped":
        # both ways between two nodes meet in one group, so neither is joined to the other
        ends = out.select(F.least("a1", "a3").alias("lo"), F.greatest("a1", "a3").alias("hi"), (F.col("a1") <= F.col("a3")).alias("up"))
        ways = ends.groupBy("lo", "hi").agg(F.count_if("up").alias("c"), F.count_if(~F.col("up")).alias("d"))
        cap = lambda c: F.least(c, F.lit(t))
        n = cap(cap(F.col("c")) * F.when(F.col("lo") == F.col("hi"), cap(F.col("c"))).otherwise(cap(F.col("d"))))
        held = ways.where((n >= lo) if hi is None else n.between(lo, hi))
        pair = lambda x, y: F.struct(F.col(x).alias("a1"), F.col(y).alias("a3"))
        return held.select(F.explode(F.when(F.col("lo") == F.col("hi"), F.array(pair("lo", "hi"))).otherwise(F.array(pair("lo", "hi"), pair("hi", "lo")))).alias("p")).select("p.*")
    left = prune(out, ["a1", "a3"], t, ["a2"], is_set=True)
    right = turned(left, a0="a2")
    return bounded_count(prune(left.join(right, ["a1", "a3"]), ["a1", "a3"], t, ["a0", "a2"]), ["a1", "a3"], lo, hi, distinct=False)


def triangle_nodes(edges: DataFrame, lo: int, hi: int | None = None) -> DataFrame:
    """Nodes (column node) on lo to hi closed 3-walks a -> b -> c -> a; the closing edge caps the walks of each node."""
    t = witness_bound(lo, hi)
    walks = _two_paths(edges, "a", "b", "c").join(edges.select(F.col("src").alias("c"), F.col("dst").alias("a")), ["a", "c"])
    return bounded_count(prune(walks, ["a"], t, ["b", "c"]), ["a"], lo, hi, distinct=False).select(F.col("a").alias("node"))
