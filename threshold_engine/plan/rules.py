"""Rewrites of expressions. Each keeps, for every key, min(t, size) members."""

from __future__ import annotations

from dataclasses import replace

from ..model import algebra as A


def insert_root_prune(e: A.BoundedCount, witness) -> A.BoundedCount:
    """Counting up to a bound needs no more witnesses than the bound asks for."""
    from .threshold import witness_bound

    return replace(e, child=A.Prune(e.child, e.keys, tuple(witness), witness_bound(e.lo, e.hi)))


def push_prune_join(p: A.Prune, counted) -> A.Prune:
    """Each side of a join keeps t members for what the key and the other side see of it."""
    join = p.child
    assert isinstance(join, A.Join)
    sides = []
    for side, other in ((join.left, join.right), (join.right, join.left)):
        key = tuple(c for c in side.cols if c in p.keys or c in other.cols or c not in counted)
        own = tuple(c for c in counted if c in side.cols and c not in key)
        sides.append(A.Prune(side, key, own, p.t) if own else side)
    return replace(p, child=A.Join(*sides))


def push_prune_project(p: A.Prune) -> A.Prune:
    """Below a projection the columns about to go belong to the key."""
    proj = p.child
    assert isinstance(proj, A.Project)
    gone = tuple(c for c in proj.child.cols if c not in proj.keep)
    inner = A.Prune(proj.child, (*p.keys, *gone), p.witness, p.t)
    return replace(p, child=A.Project(inner, proj.keep))


def push_all(e: A.Expr, counted) -> A.Expr:
    """Both pushes down to the scans. Inserted prunes that change nothing are not kept."""
    if isinstance(e, A.Prune):
        if isinstance(e.child, A.Join):
            q = push_prune_join(e, counted)
            return replace(q, child=A.Join(*(push_all(s, counted) for s in q.child.children)))
        if isinstance(e.child, A.Project) and set(e.child.child.cols) != set(e.child.keep):
            inner = push_prune_project(e).child.child
            below = push_all(inner, counted)
            return replace(e, child=A.Project(below if isinstance(inner.child, A.Scan) else below.child if isinstance(below, A.Prune) else below, e.child.keep))
        if isinstance(e.child, A.Project):
            return replace(e, child=push_all(A.Prune(e.child.child, e.keys, e.witness, e.t), counted).child)
        return replace(e, child=push_all(e.child, counted))
    if isinstance(e, A.Join):
        return A.Join(push_all(e.left, counted), push_all(e.right, counted))
    if isinstance(e, A.Project):
        return replace(e, child=push_all(e.child, counted))
    return e


def simplify(e: A.Expr) -> A.Expr:
    """Of nested prunes on one key the smaller t stays; a prune without witness is a projection."""
    if isinstance(e, A.Prune):
        child = simplify(e.child)
        if isinstance(child, A.Prune) and set(child.keys) == set(e.keys):
            return A.Prune(child.child, e.keys, e.witness, min(e.t, child.t))
        return replace(e, child=child) if e.witness else A.Project(child, e.keys)
    if isinstance(e, A.Join):
        return A.Join(simplify(e.left), simplify(e.right))
    if isinstance(e, A.Project):
        child = simplify(e.child)
        return simplify(A.Project(child.child, e.keep)) if isinstance(child, A.Project) else A.Project(child, e.keep)
    if isinstance(e, (A.BoundedCount,)):
        return replace(e, child=simplify(e.child))
    return e


def saturate(pool, x, y, t: int) -> A.Saturated | None:
    """Capped counts for members over the keys x that share no counted column; None where they do."""
    riders = [m.riders | (m.keys & set(y)) for m in pool]
    if sum(map(len, riders)) != len(set().union(*riders)) or set().union(*riders) != set(y):
        return None
    return A.Saturated(tuple(m.expr for m in pool), tuple(x), t)
