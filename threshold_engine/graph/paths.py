"""Pairs of nodes joined by many different k-hop paths."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..exec.bounded_count import within
from ..exec.prune import prune
from ..io.sinks import cut_lineage, settle
from ..plan.threshold import witness_bound
from .blocks import walk_pairs
from .neighbours import CUT_EVERY, named


def path_witnesses(edges: DataFrame, k: int, t: int) -> DataFrame:
    """(a0, ak, path): for each pair up to t interiors (arrays of k - 1 nodes)."""
    level = edges.select(F.col("src").alias("a0"), F.col("dst").alias("ak"), F.array().cast("array<long>").alias("path")).distinct()
    for _ in range(2, k + 1):
        step = named(edges, "from", "a0").join(level, "a0")
        level = prune(step.select(F.col("from").alias("a0"), "ak", F.concat(F.array("a0"), F.col("path")).alias("path")), ["a0", "ak"], t, ["path"])
    return level


def path_counts(edges: DataFrame, k: int, t: int) -> DataFrame:
    """(a0, ak, paths): the least of t and the number of paths. Sums may be capped at every hop since no interior node is counted twice.

    Long paths settle the edges by their targets, and cut their plans.
    """
    if k > CUT_EVERY:
        edges = settle(edges.select("src", "dst").distinct(), "dst")
    level = edges.select(F.col("src").alias("a0"), F.col("dst").alias("ak")).distinct().withColumn("paths", F.lit(1).cast("long"))
    for hop in range(2, k + 1):
        step = named(edges, "from", "a0").join(level, "a0").select(F.col("from").alias("a0"), "ak", "paths")
        level = step.groupBy("a0", "ak").agg(F.least(F.sum("paths"), F.lit(t).cast("long")).alias("paths"))
        if hop % CUT_EVERY == 0 and hop < k:
            level = cut_lineage(level)
    return level


def k_hop_multipaths(edges: DataFrame, k: int, lo: int, hi: int | None = None, witness: str = "count") -> DataFrame:
    """Pairs (a0, ak) with lo to hi paths. witness: count carries capped counts, path the interiors themselves.

    walks carries capped counts too, but where nearly all pairs have paths: they are counted in the tasks that return them.
    Nodes are bigint then.
    """
    t = witness_bound(lo, hi)
    if witness == "walks":
        return walk_pairs(edges, k, lo, hi).select(F.col("x").alias("a0"), F.col("y").alias("ak"))
    if witness == "count":
        return path_counts(edges, k, t).where(within("paths", lo, hi)).select("a0", "ak")
    n = path_witnesses(edges, k, t).groupBy("a0", "ak").agg(F.count("*").alias("paths"))
    return n.where(within("paths", lo, hi)).select("a0", "ak")
