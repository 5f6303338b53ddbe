"""Counting answers."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model.query import ConjunctiveQuery, ThresholdQuery
from ..plan.compile import to_df
from ..plan.hypergraph import join_tree
from ..plan.planner import plan_full, plan_pruned, plan_threshold


def count_up_to(q: ConjunctiveQuery, t: int) -> DataFrame:
    """One row with `answers`, the least of t and the number of answers."""
    return to_df(plan_pruned(q, (), q.out, t)).select(*q.out).limit(t).agg(F.count("*").alias("answers"))


def projection_free(q: ConjunctiveQuery) -> list[DataFrame]:
    """Frames over output variables only whose natural join is q: hidden variables are projected away first."""
    from ..plan.planner import eliminate

    if set(q.out) == set(q.variables):
        return [a.frame().dropna().distinct() for a in q.atoms]
    pool = eliminate(q, q.out, (), None)
    return [to_df(m.expr).select(*[v for v in q.out if v in m.keys]).distinct() for m in pool]


def weighted_tree(frames: list[DataFrame]):
    """(tree in children-first order, frames with _w: the number of answers below each tuple); None if cyclic.

    No join result is ever held: each frame is summed by what it shares with its parent and multiplied into it.
    """
    tree = join_tree([f.columns for f in frames])
    if tree is None:
        return None
    out = [f.withColumn("_w", F.lit(1).cast("long")) for f in frames]
    for i, p in tree:
        if p is None:
            continue
        on = [c for c in frames[i].columns if c in frames[p].columns]
        below = out[i].groupBy(*on).agg(F.sum("_w").alias("_b"))
        joined = out[p].join(below, on) if on else out[p].crossJoin(below)
        out[p] = joined.select(*frames[p].columns, (F.col("_w") * F.col("_b")).alias("_w"))
    return tree, out


def count_answers(q: ConjunctiveQuery) -> DataFrame:
    """One row with `answers`, the number of distinct answers."""
    frames = projection_free(q)
    got = weighted_tree(frames)
    if got is None:
        return to_df(plan_full(q, q.out, (), "early")).agg(F.count("*").alias("answers"))
    tree, out = got
    return out[tree[-1][0]].agg(F.coalesce(F.sum("_w"), F.lit(0)).cast("long").alias("answers"))


def count_threshold(tq: ThresholdQuery, strategy: str = "from_key") -> DataFrame:
    """One row with `answers`, the number of answers of a threshold query."""
    from ..engine import threshold_query

    if tq.domain is None:
        return to_df(plan_threshold(tq, strategy)).agg(F.count("*").alias("answers"))
    return threshold_query(tq.p, tq.x, tq.y, tq.lo, tq.hi, tq.domain, strategy).agg(F.count("*").alias("answers"))


def approx_count(q: ConjunctiveQuery, rsd: float = 0.02) -> DataFrame:
    """One row with an approximate `answers` and the relative standard deviation asked for."""
    naive = to_df(plan_full(q, q.variables, (), "naive")) if len(q.atoms) == 1 else to_df(plan_full(q, q.out, (), "early"))
    return naive.agg(F.approx_count_distinct(F.struct(*q.out), rsd).alias("answers")).withColumn("rsd", F.lit(rsd))
