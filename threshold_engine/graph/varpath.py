"""Nodes reachable from seeds by labelled paths of bounded length, with early stop."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..io.sinks import cut_lineage


def reach(edges: DataFrame, seeds: DataFrame, labels: list[str] | None = None, max_steps: int = 10, limit: int | None = None, directed: bool = False) -> DataFrame:
    """(step, node): each node at its least step from the seeds (column node, step 0), seeds included.

    A round joins only the nodes of the last step, and the search ends when `limit` nodes are found, when nothing new
    comes or at max_steps. With a limit, the first ones by (step, node) are returned.
    """
    e = edges if labels is None else edges.where(F.col("label").isin(labels))
    e = e.select("src", "dst")
    if not directed:
        e = e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    e = cut_lineage(e)  # every round reads the edges
    seen = cut_lineage(seeds.select(F.lit(0).alias("step"), "node").distinct())
    last, found = seen, seen.count()
    for step in range(1, max_steps + 1):
        if limit is not None and found >= limit:
            break
        new = last.join(e.withColumnRenamed("src", "node"), "node").select(F.col("dst").alias("node")).distinct()
        last = cut_lineage(new.join(seen, "node", "left_anti").select(F.lit(step).alias("step"), "node"))
        n = last.count()
        if not n:
            break
        seen, found = seen.unionByName(last), found + n
    return seen if limit is None else seen.orderBy("step", "node").limit(limit)
