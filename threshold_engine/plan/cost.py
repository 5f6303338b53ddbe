"""When pruning pays."""

from __future__ import annotations

import math
import re

import pandas as pd
from pyspark.sql import DataFrame

from ..model.query import Atom, ThresholdQuery
from .threshold import witness_bound

#: Rows for each saved row that a prune may cost (a sort and a shuffle) before it stops paying.
SORT_COST = 1.5


def pruned_rows(n: int, groups: int, t: int) -> float:
    """Rows left by pruning n rows in `groups` groups, at most."""
    return min(n, t * max(groups, 1))


def join_rows(left: float, right_rows: int, right_groups: int) -> float:
    return left * (right_rows / max(right_groups, 1))


#: Rows of a table that `auto` looks at, at most, to see how often values repeat.
LOOK_AT = 2_000


def _scan_only(df: DataFrame) -> bool:
    """Nothing but projections and filters over tables that are there: its first rows cost no shuffle."""
    return not re.search(r"^[\s:+|-]*(Join|Aggregate|Window|Distinct|Deduplicate|Sort|Repartition|RepartitionByExpression|Generate|MapIn|FlatMap|Except|Intersect|Union)", df._jdf.queryExecution().optimizedPlan().toString(), re.M)


def statistics(a: Atom) -> dict[str, float | None]:
    """Estimated rows and distinct values of each variable, without a pass over the data.

    Rows come from the optimizer's size of the plan. Distinct values come from the first LOOK_AT rows at most, scaled
    up by how many values occur once there; they are None where the first rows would cost a shuffle.
    """
    frame = a.frame()
    stats = frame._jdf.queryExecution().optimizedPlan().stats()
    count = stats.rowCount()
    width = 8 * len(a.variables) + 8
    n = float(str(count.get())) if count.isDefined() else float(str(stats.sizeInBytes())) / width
    if not _scan_only(frame):
        return {"n": n, **dict.fromkeys(a.variables)}
    seen = pd.DataFrame(frame.select(*a.variables).take(LOOK_AT), columns=list(a.variables))
    if len(seen) < LOOK_AT:
        n = float(len(seen))
    out: dict[str, float | None] = {"n": n}
    for v in a.variables:
        times = seen[v].value_counts()
        once = int((times == 1).sum())
        grown = math.sqrt(max(1.0, n / max(1, len(seen))))
        out[v] = min(n, float(len(times) - once + once * grown)) if len(seen) else 0.0
    return out


def estimate(tq: ThresholdQuery, stats: list[dict[str, float]] | None = None) -> dict[str, float]:
    """Estimated intermediate rows of the early-projection and the pruned plan, from uniform fan-outs along the atoms."""
    stats = [statistics(a) for a in tq.p.atoms] if stats is None else stats
    t = witness_bound(max(tq.lo, 1), tq.hi)
    early = kept = float(stats[-1]["n"])
    total_early = total_kept = 0.0
    for a, s in list(zip(tq.p.atoms, stats))[-2::-1]:
        link = [v for v in a.variables if any(v in b.variables for b in tq.p.atoms if b is not a)]
        groups = max([s[v] or s["n"] for v in link] or [1])
        fan = s["n"] / max(groups, 1)
        keys = max([s[v] or s["n"] for v in a.variables if v not in link] or [groups])
        ends = max(x.get(v) or x["n"] for x in stats for v in tq.y if v in x)
        early = min(early * fan, keys * ends)
        kept = min(pruned_rows(int(kept), int(groups), t) * fan, s["n"] * t)
        total_early, total_kept = total_early + early, total_kept + kept
    return {"early": total_early, "from_key": total_kept}


def choose(tq: ThresholdQuery, stats=None) -> str:
    """from_key where pruning saves rows; early for one atom, or where groups are about as small as t anyway.

    Where repeats are unknown: from_key, whose size has a bound, while that of early projection grows with the hops.
    """
    if len(tq.p.atoms) == 1:
        return "early"
    stats = [statistics(a) for a in tq.p.atoms] if stats is None else stats
    if any(x is None for s in stats for x in s.values()):
        return "from_key"
    e = estimate(tq, stats)
    return "from_key" if e["from_key"] * SORT_COST < e["early"] else "early"
