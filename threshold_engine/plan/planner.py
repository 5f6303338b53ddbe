"""From queries to expressions."""

from __future__ import annotations

from dataclasses import dataclass

from ..model import algebra as A
from ..model.query import ConjunctiveQuery, ThresholdQuery
from . import rules
from .hypergraph import elimination_order
from .threshold import witness_bound

STRATEGIES = ("naive", "early", "from_full", "from_key", "capped", "auto")


@dataclass(frozen=True)
class Member:
    """A partial result: its expression, its columns that may still join, and counted columns that only ride along."""

    expr: A.Expr
    keys: frozenset
    riders: frozenset


def _join_all(members: list[Member]) -> A.Expr:
    """Joined smallest first, next always one that shares a column if there is one."""
    todo = sorted(members, key=lambda m: (len(m.keys), sorted(m.keys)))
    first = todo.pop(0)
    expr, have = first.expr, set(first.keys)
    while todo:
        i = next((i for i, m in enumerate(todo) if m.keys & have), 0)
        m = todo.pop(i)
        expr, have = A.Join(expr, m.expr), have | m.keys
    return expr


def _ordered(cols, like) -> tuple[str, ...]:
    return tuple(c for c in like if c in cols)


def eliminate(q: ConjunctiveQuery, x, y, t: int | None) -> list[Member]:
    """Members over key columns x, after every other variable is gone in an order of least width for x.

    t None: plain set projections, and y counts as kept. Otherwise counted columns that leave the key ride along as
    witnesses, t for each key.
    """
    like = tuple(dict.fromkeys((*x, *y, *q.variables)))
    keep = set(x) if t is not None else set(x) | set(y)
    order, _ = elimination_order([a.variables for a in q.atoms], keep)
    pool = [Member(A.Scan(a), frozenset(a.variables), frozenset()) for a in q.atoms]
    for v in order:
        group = [m for m in pool if v in m.keys]
        if not group:
            continue
        rest = [m for m in pool if v not in m.keys]
        keys = frozenset().union(*(m.keys for m in group))
        elsewhere = frozenset().union(*(m.keys for m in rest), frozenset())
        stay = frozenset(c for c in keys if c in elsewhere or c in keep)
        riders = frozenset().union(*(m.riders for m in group)) | ((keys - stay) & frozenset(y if t is not None else ()))
        expr = A.Project(_join_all(group), (*_ordered(stay, like), *_ordered(riders, like)))
        if riders:
            expr = A.Prune(expr, _ordered(stay, like), _ordered(riders, like), t)
        pool = [*rest, Member(expr, stay, riders)]
    return pool


def plan_pruned(q: ConjunctiveQuery, x, y, t: int, strategy: str = "from_key") -> A.Expr:
    """An expression with min(t, size) members y of every x-group of q."""
    x, y = tuple(dict.fromkeys(x)), tuple(dict.fromkeys(y))  # the order of y is the order in which witnesses are small
    if strategy == "from_key":
        pool = eliminate(q, x, y, t)
        return rules.simplify(rules.push_all(A.Prune(A.Project(_join_all(pool), (*x, *y)), x, y, t), y))
    full = plan_full(q, x, y, "early")
    if strategy == "from_full":
        return rules.simplify(rules.push_all(A.Prune(full, x, y, t), y))
    raise ValueError(f"unknown strategy {strategy}")


def plan_full(q: ConjunctiveQuery, x, y, strategy: str) -> A.Expr:
    """All (x, y) of q: joined as written and projected at the end (naive), or with early set projections (early)."""
    out = tuple(dict.fromkeys((*x, *y)))
    if strategy == "naive":
        expr: A.Expr = A.Scan(q.atoms[0])
        for a in q.atoms[1:]:
            expr = A.Join(expr, A.Scan(a))
        return A.Project(expr, out)
    return A.Project(_join_all(eliminate(q, x, y, None)), out)


def plan_threshold(tq: ThresholdQuery, strategy: str = "from_key") -> A.Expr:
    """Quantifier only, lo >= 1: the keys of p that have lo to hi members."""
    x, lo = tuple(v for v in tq.x if v in tq.p.variables), max(tq.lo, 1)
    t = witness_bound(lo, tq.hi)
    if strategy == "auto":
        from .cost import choose

        strategy = choose(tq)
    if strategy in ("naive", "early"):
        return A.BoundedCount(plan_full(tq.p, x, tq.y, strategy), x, lo, tq.hi)
    if strategy == "capped":
        pool = eliminate(tq.p, x, tq.y, t)
        return A.BoundedCount(rules.saturate(pool, x, tq.y, t) or plan_pruned(tq.p, x, tq.y, t), x, lo, tq.hi)
    return A.BoundedCount(plan_pruned(tq.p, x, tq.y, t, strategy), x, lo, tq.hi)
