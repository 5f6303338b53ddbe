"""Threshold queries in three notations: logic, SQL and algebra."""

from __future__ import annotations

from . import algebra as A
from .query import ThresholdQuery


def _bounds(lo: int, hi: int | None) -> str:
    return f"[{lo}, {'inf' if hi is None else hi}]"


def logic(tq: ThresholdQuery) -> str:
    atoms = " and ".join(f"{a.name}({', '.join(v for _, v in a.binding)})" for a in tq.p.atoms)
    inner = f"exists {', '.join(tq.hidden)}: {atoms}" if tq.hidden else atoms
    dom = " and q(x)" if tq.domain is not None else ""
    return f"answer({', '.join(tq.x)}) := count {_bounds(tq.lo, tq.hi)} ({', '.join(tq.y)}) of ({inner}){dom}"


def sql(tq: ThresholdQuery) -> str:
    owner: dict[str, str] = {}
    tables, on = [], []
    for i, a in enumerate(tq.p.atoms):
        tables.append(f"{a.name} t{i}")
        for c, v in a.binding:
            if v in owner:
                on.append(f"{owner[v]} = t{i}.{c}")
            owner.setdefault(v, f"t{i}.{c}")
    keys, y = [owner[v] for v in tq.x if v in owner], ", ".join(owner[v] for v in tq.y)
    count = f"COUNT(DISTINCT {y})" if tq.y else "COUNT(*)"
    test = f"{count} >= {tq.lo}" if tq.hi is None else f"{count} BETWEEN {tq.lo} AND {tq.hi}"
    where = f" WHERE {' AND '.join(on)}" if on else ""
    group = f" GROUP BY {', '.join(keys)}" if keys else ""
    return f"SELECT {', '.join(keys) or '1'} FROM {', '.join(tables)}{where}{group} HAVING {test}"


def expression(e: A.Expr) -> str:
    if isinstance(e, A.Scan):
        return f"{e.atom.name}({','.join(e.cols)})"
    if isinstance(e, A.Join):
        return f"({expression(e.left)} join {expression(e.right)})"
    if isinstance(e, A.Project):
        return f"project[{','.join(e.keep)}]({expression(e.child)})"
    if isinstance(e, A.Prune):
        return f"prune[{','.join(e.keys)};{e.t}]({expression(e.child)})"
    if isinstance(e, A.Saturated):
        return f"capped[{','.join(e.keys)};{e.t}]({' * '.join(map(expression, e.parts))})"
    return f"count[{','.join(e.keys)};{_bounds(e.lo, e.hi)}]({expression(e.child)})"


def explain_algebra(tq: ThresholdQuery, strategy: str = "from_key") -> str:
    from ..plan.planner import plan_threshold

    return expression(plan_threshold(tq, strategy))
