"""Public interface: threshold, limit and further queries over DataFrames."""

from __future__ import annotations

from dataclasses import asdict

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .exec.bounded_count import within
from .exec.prune import prune
from .graph.rpq import path_ends
from .io.sources import table
from .model.printer import expression, logic, sql
from .model.algebra import width
from .model.query import Atom, ConjunctiveQuery, PathAtom, ThresholdQuery, atom, cq
from .modes.count import approx_count, count_answers, count_threshold, count_up_to
from .modes.boolean import exists
from .modes.enumerate import enumerate_answers, page
from .modes.sample import answer_at, sample_answers
from .plan.compile import natural_join, to_df
from .plan.hypergraph import analyse
from .plan.planner import plan_full, plan_pruned, plan_threshold
from .plan.threshold import classify, witness_bound

__all__ = ["Atom", "PathAtom", "answer_at", "approx_count", "atom", "count_answers", "count_threshold", "count_up_to", "cq", "enumerate_answers", "exists", "explain_threshold", "limit_query", "page", "path_threshold", "sample_answers", "table", "threshold_all", "threshold_query", "threshold_union"]


def _domain(domain) -> DataFrame | None:
    if isinstance(domain, ConjunctiveQuery):
        return to_df(plan_full(domain, domain.out, (), "early"))
    return domain


def threshold_query(p: ConjunctiveQuery, x, y, lo: int, hi: int | None = None, domain=None, strategy: str = "auto", how: str = "canonical") -> DataFrame:
    """Keys x for which p has lo to hi distinct y; with a domain (query or frame), its rows that satisfy this.

    The domain may have further columns, which are returned too, and keys that p doesn't use. If p uses none of the
    keys, it is one test for all rows. lo = 0 needs a domain. strategy is one of plan.planner.STRATEGIES.
    """
    tq = ThresholdQuery(p, tuple(x), tuple(y), lo, hi, domain)
    dom, kind = _domain(domain), classify(lo, hi)
    used = [v for v in tq.x if v in p.variables]
    if kind == "contradiction":
        return dom.limit(0) if dom is not None else to_df(plan_full(p, used, (), "early")).limit(0)
    if dom is None:
        return to_df(plan_threshold(tq, strategy), how)
    if kind == "trivial":
        return dom
    if kind == "none":
        have = to_df(plan_full(p, used, (), "early"))
        return dom.join(have, used, "left_anti") if used else dom.join(have.limit(1), how="left_anti")
    if kind == "quantified":
        held = to_df(plan_threshold(tq, strategy), how)
        return dom.join(held, used, "left_semi") if used else dom.join(held, how="left_semi")
    t = witness_bound(lo, hi)
    few = to_df(plan_pruned(p, used, tq.y, t), how)
    counts = few.groupBy(*used).agg(F.count("*").alias("_n"))
    out = dom.join(counts, used, "left") if used else dom.crossJoin(counts)
    return out.where(F.coalesce("_n", F.lit(0)) <= hi).select(*dom.columns)


def threshold_union(p: ConjunctiveQuery, x, y, hi: int, domain) -> DataFrame:
    """lo = 0 in the two-branch form: domain rows with 1 to hi members, and those without any."""
    dom, used = _domain(domain), [v for v in x if v in p.variables]
    have = to_df(plan_full(p, used, (), "early"))
    none = dom.join(have, used, "left_anti")
    return none if hi == 0 else threshold_query(p, x, y, 1, hi, dom).unionByName(none)


def path_threshold(p: ConjunctiveQuery, path: PathAtom, x, lo: int, hi: int | None = None) -> DataFrame:
    """threshold_query of p with the path as a further atom, for lo to hi distinct ends of the path; p has its source, and the end is no variable of p.

    No pair of source and end is made: ends come as bits to the sources, and from there to the keys.
    """
    x = list(dict.fromkeys(x))
    if lo < 1 or not x or path.target in (*p.variables, *x):
        raise ValueError("lo starts at 1, there is a key, and the end of the path is neither in the query nor a key")
    if hi is not None and hi < lo:
        return to_df(plan_full(p, x, (), "early")).limit(0)
    bits = path_ends(path.edges, path.path, path.directed).withColumnRenamed("node", path.source)
    have = to_df(plan_full(p, (*x, path.source), (), "early"))
    sets = have.join(bits, path.source).groupBy(*x, "block").agg(F.bit_or("bits").alias("bits"))
    n = sets.groupBy(*x).agg(F.sum(F.bit_count("bits")).alias("_n"))
    return n.where(within("_n", lo, hi)).select(*x)


def threshold_all(parts: list[DataFrame], x) -> DataFrame:
    """Keys that satisfy several threshold queries at once: the first, semi-joined to the others."""
    out = parts[0]
    for p in parts[1:]:
        out = out.join(p, list(x), "left_semi")
    return out


def limit_query(q: ConjunctiveQuery, t: int, canonical: bool = False, how: str | None = None) -> DataFrame:
    """t answers of q (all if fewer): any, or the first in order of the output columns. Witnesses are pruned below every join."""
    how = how or ("canonical" if canonical else "arbitrary")
    if canonical and how not in ("canonical", "rank_fused"):
        raise ValueError("the first answers in order need the smallest witnesses")
    expr = plan_pruned(q, (), q.out, t)
    return prune(to_df(expr, how).select(*q.out), [], t, list(q.out), "canonical" if canonical else "arbitrary")


def explain_threshold(tq: ThresholdQuery, strategy: str = "from_key") -> str:
    e = plan_threshold(tq, strategy)
    widths = asdict(analyse([a.variables for a in tq.p.atoms], (*tq.x, *tq.y), tq.x))
    return "\n".join([logic(tq), sql(tq), expression(e), f"width of this plan: {width(e)}", f"widths: {widths}", f"witnesses a key: {witness_bound(max(tq.lo, 1), tq.hi)}"])
