"""Early set projections without pruning: the classical plan of a conjunctive query."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..exec.bounded_count import bounded_count, within
from ..graph.blocks import pair_counts
from ..model.query import ThresholdQuery
from ..plan.compile import to_df
from ..plan.planner import plan_threshold


def early_projection(tq: ThresholdQuery) -> DataFrame:
    return to_df(plan_threshold(tq, "early"))


classical = early_projection


def early_pairs(edges: DataFrame, k: int) -> DataFrame:
    """All distinct (x, y) with a k-hop path."""
    level = edges.select(F.col("src").alias("x"), F.col("dst").alias("y")).distinct()
    for _ in range(2, k + 1):
        level = edges.select(F.col("src").alias("from"), F.col("dst").alias("x")).join(level, "x").select(F.col("from").alias("x"), "y").distinct()
    return level


def early_neighbours(edges: DataFrame, k: int, lo: int, hi: int | None = None, striped: bool = False) -> DataFrame:
    """striped: a hop's pairs are all made and projected too, but in the task that counts them. Nodes are bigint then."""
    if striped:
        return pair_counts(edges, k).where((F.col("hop") == k) & within("n", lo, hi)).select(F.col("x").alias("node"))
    return bounded_count(early_pairs(edges, k), ["x"], lo, hi, distinct=False).select(F.col("x").alias("node"))
