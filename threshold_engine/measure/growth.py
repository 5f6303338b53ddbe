"""How a measure moves with a parameter."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def fit(points: list[tuple[float, float]]) -> dict[str, float]:
    """Slopes and fits of y against x: straight (linear), log y (exponential) and log-log (power)."""
    x, y = (np.array(c, float) for c in zip(*sorted(points)))

    def line(a, b):
        slope, base = np.polyfit(a, b, 1)
        rest = b - (slope * a + base)
        spread = ((b - b.mean()) ** 2).sum()
        return float(slope), float(1 - (rest**2).sum() / spread) if spread else 1.0

    lin, r_lin = line(x, y)
    exp, r_exp = line(x, np.log(np.maximum(y, 1e-9)))
    power, r_pow = line(np.log(x), np.log(np.maximum(y, 1e-9)))
    return {"linear": lin, "linear_r2": r_lin, "factor": float(np.exp(exp)), "exponential_r2": r_exp, "power": power, "power_r2": r_pow}


def by_threshold(edges: DataFrame, k: int, ts: list[int]) -> DataFrame:
    """Rows of the last pruned level for each t: at most linear in t."""
    from ..graph.neighbours import levels

    out = None
    for t in ts:
        row = levels(edges, k, t).agg(F.count("*").alias("rows")).select(F.lit(t).alias("t"), "rows")
        out = row if out is None else out.unionByName(row)
    return out
