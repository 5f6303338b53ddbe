"""Expressions to DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..exec.bounded_count import bounded_count, within
from ..exec.prune import prune
from ..model import algebra as A


def natural_join(a: DataFrame, b: DataFrame) -> DataFrame:
    on = [c for c in a.columns if c in b.columns]
    return a.join(b, on) if on else a.crossJoin(b)


def to_df(e: A.Expr, how: str = "canonical") -> DataFrame:
    if isinstance(e, A.Scan):
        return e.atom.frame()
    if isinstance(e, A.Join):
        return natural_join(to_df(e.left, how), to_df(e.right, how))
    if isinstance(e, A.Project):
        return to_df(e.child, how).select(*e.keep).distinct()
    if isinstance(e, A.Prune):
        # prune works on sets: it removes duplicates itself, so a set projection right below is only a choice of columns
        child = e.child
        d = to_df(child.child, how).select(*child.keep) if isinstance(child, A.Project) else to_df(child, how)
        return prune(d.dropna(subset=list(e.witness)), list(e.keys), e.t, list(e.witness), how)
    if isinstance(e, A.Saturated):
        keys, out, factor = list(e.keys), None, F.lit(1)
        for i, part in enumerate(e.parts):
            d = to_df(part, how)
            own = [c for c in d.columns if c in keys]
            rest = [c for c in d.columns if c not in keys]
            c = (d.dropna(subset=rest).groupBy(*own).agg(F.least(F.count("*"), F.lit(e.t)).alias(f"_c{i}")) if rest else d.select(*own).distinct().withColumn(f"_c{i}", F.lit(1)))
            out = c if out is None else natural_join(out, c)
            factor = F.least(factor * F.col(f"_c{i}"), F.lit(e.t))
        return out.select(*keys, factor.alias("_count"))
    if isinstance(e, A.BoundedCount):
        if isinstance(e.child, A.Saturated):
            return to_df(e.child, how).where(within("_count", e.lo, e.hi)).select(*e.keys)
        return bounded_count(to_df(e.child, how), list(e.keys), e.lo, e.hi)
    raise TypeError(type(e))
