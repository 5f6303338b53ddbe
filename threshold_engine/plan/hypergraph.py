"""Hypergraphs of queries: elimination orders and widths. Everything here has the size of a query."""

from __future__ import annotations

from dataclasses import dataclass
from functools import lru_cache
from itertools import combinations

EXACT_UP_TO = 12


def _reach(edges: tuple[frozenset, ...], gone: frozenset, v: str) -> frozenset:
    """Variables still there that share an edge with v once `gone` has been eliminated."""
    seen, todo, out = {v}, [v], set()
    while todo:
        u = todo.pop()
        for e in edges:
            if u in e:
                for w in e - seen:
                    seen.add(w)
                    if w in gone:
                        todo.append(w)
                    else:
                        out.add(w)
    return frozenset(out)


def elimination_order(edges, keep=(), last=()) -> tuple[list[str], int]:
    """An order of all variables outside keep whose largest step is least, and that largest step (columns joined).

    Steps count the eliminated variable and those met with it. `last` is eliminated only after all others.
    """
    es = tuple(frozenset(e) for e in edges)
    keep, last = frozenset(keep), frozenset(last)
    todo = sorted(frozenset().union(*es, frozenset()) - keep)
    if len(todo) > EXACT_UP_TO:
        gone: frozenset = frozenset()
        order, worst = [], 0
        while len(order) < len(todo):
            rest = [v for v in todo if v not in gone]
            pool = [v for v in rest if v not in last] or rest
            fill = lambda v: sum(1 for a, b in combinations(sorted(_reach(es, gone, v)), 2) if not any(a in e and b in e for e in es))
            v = min(pool, key=lambda v: (len(_reach(es, gone, v)), fill(v), v))
            worst = max(worst, len(_reach(es, gone, v)) + 1)
            order.append(v)
            gone |= {v}
        return order, worst

    @lru_cache(maxsize=None)
    def best(left: frozenset) -> tuple[int, int, tuple[str, ...]]:
        """Least (largest step, sum of steps, order) to eliminate `left` after everything else is gone."""
        if not left:
            return 0, 0, ()
        gone = frozenset(todo) - left
        pool = [v for v in sorted(left) if v not in last] or sorted(left)
        out = None
        for v in pool:
            step = len(_reach(es, gone, v)) + 1
            w, s, rest = best(left - {v})
            cand = (max(step, w), step + s, (v, *rest))
            out = cand if out is None or cand < out else out
        return out

    w, _, order = best(frozenset(todo))
    return list(order), w


def is_acyclic(edges) -> bool:
    """Ears: an edge whose variables are its own or all inside one other edge can be taken away, until none is left."""
    es = [frozenset(e) for e in edges]
    changed = True
    while changed and len(es) > 1:
        changed = False
        for i, e in enumerate(es):
            rest = es[:i] + es[i + 1 :]
            inside = e & frozenset().union(*rest)
            if any(inside <= f for f in rest):
                es = rest
                changed = True
                break
    return len(es) <= 1


def join_tree(edges) -> list[tuple[int, int | None]] | None:
    """(edge, its parent) in an order of children before parents; None if cyclic."""
    es = {i: frozenset(e) for i, e in enumerate(edges)}
    out: list[tuple[int, int | None]] = []
    while len(es) > 1:
        for i in sorted(es):
            rest = {j: f for j, f in es.items() if j != i}
            inside = es[i] & frozenset().union(*rest.values())
            host = next((j for j in sorted(rest) if inside <= rest[j]), None)
            if host is not None:
                out.append((i, host))
                del es[i]
                break
        else:
            return None
    return [*out, *[(i, None) for i in es]]


def cover_number(variables, edges) -> int:
    """Fewest edges that hold all variables."""
    variables, es = frozenset(variables), [frozenset(e) for e in edges]
    for n in range(len(es) + 1):
        if any(variables <= frozenset().union(*c) for c in combinations(es, n)):
            return n
    return len(es) + 1


def star_size(edges, out) -> int:
    """Most output variables around one connected set of other variables, no two of them in one edge."""
    es, out = [frozenset(e) for e in edges], frozenset(out)
    inner = frozenset().union(*es, frozenset()) - out
    worst, seen = 0, set()
    for v in sorted(inner):
        if v in seen:
            continue
        part, grown = {v}, True
        while grown:
            grown = False
            for e in es:
                if e & part and (e & inner) - part:
                    part |= e & inner
                    grown = True
        seen |= part
        around = sorted(frozenset().union(*[e for e in es if e & part]) & out)
        for n in range(len(around), worst, -1):
            if any(not any(len(set(c) & e) > 1 for e in es) for c in combinations(around, n)):
                worst = max(worst, n)
                break
    return worst


@dataclass(frozen=True)
class Widths:
    acyclic: bool
    width: int  # columns of the largest step with all outputs kept
    projection_width: int  # the same, keeping only `key`
    tree_width: int
    free_connex_tree_width: int
    star_size: int
    cover_width: int  # most edges needed to cover a step


def analyse(edges, out, key=None) -> Widths:
    """Widths of the query with these edges and output; key: the output to keep for projection_width (all if None)."""
    es = [frozenset(e) for e in edges]
    everything = frozenset().union(*es, frozenset())
    out = frozenset(out)
    key = out if key is None else frozenset(key)

    def kept_width(keep):
        _, w = elimination_order(es, keep)
        return max(w, len(keep), *(len(e) for e in es))

    _, boolean = elimination_order(es)
    order, connex = elimination_order(es, (), last=out)
    cover = max([cover_number(_reach(tuple(es), frozenset(order[:i]), v) | {v}, es) for i, v in enumerate(order)], default=1)
    return Widths(is_acyclic(es), kept_width(out), kept_width(key), max(boolean, *(len(e) for e in es)) - 1 if everything else 0, max(connex, *(len(e) for e in es)) - 1, star_size(es, out), cover)
