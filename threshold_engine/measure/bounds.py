"""Observed sizes against the bounds of theory."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph.neighbours import levels, named


def check(edges: DataFrame, k: int, t: int) -> DataFrame:
    """For hops 2 to k: candidates (rows offered to the prune) against t * edges, level rows against t * nodes."""
    e = edges.agg(F.count("*").alias("m"), F.count_distinct("src").alias("nodes"))
    out = None
    for hop in range(2, k + 1):
        before = levels(edges, hop - 1, t)
        offered = named(edges, "from", "x").join(before, "x").agg(F.count("*").alias("candidates"))
        row = offered.crossJoin(levels(edges, hop, t).agg(F.count("*").alias("level_rows"))).crossJoin(e)
        row = row.select(F.lit(hop).alias("k"), "candidates", (F.col("m") * t).alias("candidate_bound"), "level_rows", (F.col("nodes") * t).alias("level_bound"))
        out = row if out is None else out.unionByName(row)
    return out.withColumn("ok", (F.col("candidates") <= F.col("candidate_bound")) & (F.col("level_rows") <= F.col("level_bound")))
