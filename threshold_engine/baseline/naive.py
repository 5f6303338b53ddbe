"""Unpruned baselines: join everything and count, limit at the top, ranked top-k."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..exec.bounded_count import bounded_count, within
from ..model.query import ConjunctiveQuery, ThresholdQuery
from ..plan.compile import to_df
from ..plan.planner import plan_full


def naive(tq: ThresholdQuery) -> DataFrame:
    """All joins as written, then group and count distinct members."""
    joined = None
    for a in tq.p.atoms:
        f = a.frame()
        on = [] if joined is None else [c for c in f.columns if c in joined.columns]
        joined = f if joined is None else joined.join(f, on) if on else joined.crossJoin(f)
    return joined.groupBy(*tq.x).agg(F.count_distinct(*tq.y).alias("_n")).where(within("_n", tq.lo, tq.hi)).select(*tq.x)


def all_answers(q: ConjunctiveQuery) -> DataFrame:
    return to_df(plan_full(q, q.out, (), "naive"))


def top_limit(q: ConjunctiveQuery, n: int, canonical: bool = True) -> DataFrame:
    """A limit on top of the unpruned plan."""
    out = to_df(plan_full(q, q.out, (), "naive"))
    return out.orderBy(*q.out).limit(n) if canonical else out.limit(n)


def top_k(q: ConjunctiveQuery, order: list, n: int) -> DataFrame:
    """Ranked answers: an order and a limit."""
    return to_df(plan_full(q, q.out, (), "naive")).orderBy(*order).limit(n)


def naive_neighbours(edges: DataFrame, k: int, lo: int, hi: int | None = None) -> DataFrame:
    """k-fold self-join, then count distinct targets."""
    walk = edges.select(F.col("src").alias("x"), F.col("dst").alias("y"))
    for _ in range(2, k + 1):
        walk = walk.join(edges.select(F.col("src").alias("y"), F.col("dst").alias("z")), "y").select("x", F.col("z").alias("y"))
    return walk.groupBy("x").agg(F.count_distinct("y").alias("_n")).where(within("_n", lo, hi)).select(F.col("x").alias("node"))


def naive_paths(edges: DataFrame, k: int, lo: int, hi: int | None = None) -> DataFrame:
    """All k-hop walks grouped by their ends; edges are a set, so walks are different by their interiors."""
    walk = edges.select(F.col("src").alias("a0"), F.col("dst").alias("ak"))
    for _ in range(2, k + 1):
        walk = walk.join(edges.select(F.col("src").alias("ak"), F.col("dst").alias("z")), "ak").select("a0", F.col("z").alias("ak"))
    return bounded_count(walk.withColumn("one", F.lit(1)), ["a0", "ak"], lo, hi, distinct=False)
