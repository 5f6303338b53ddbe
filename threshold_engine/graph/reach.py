"""Pairs of nodes joined by a k-hop path, up to a limit."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .neighbours import levels, named


def k_hop_pairs(edges: DataFrame, k: int, limit: int, canonical: bool = True) -> DataFrame:
    """`limit` pairs (a0, ak), or all if there are fewer: the first ones in order, or any.

    Any: if `limit` sources have a partner, one pair each is enough, so the last hop looks only at that many sources.
    """
    if canonical or k == 1:
        pairs = levels(edges, k, limit).select(F.col("x").alias("a0"), F.col("y").alias("ak"))
        return pairs.orderBy("a0", "ak").limit(limit) if canonical else pairs.limit(limit)
    level = levels(edges, k - 1, limit)
    last = named(edges, "a0", "x")
    starts = last.join(level.select("x").distinct(), "x", "left_semi").select("a0").distinct().limit(limit)
    few = last.join(F.broadcast(starts), "a0", "left_semi")
    return few.join(level, "x").select("a0", F.col("y").alias("ak")).distinct().limit(limit)
