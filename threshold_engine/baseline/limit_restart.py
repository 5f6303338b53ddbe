"""A limit pushed below the joins, with a restart on more input when too few answers survive."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame

from ..model.query import ConjunctiveQuery
from ..plan.compile import to_df
from ..plan.planner import plan_full


def limit_restart(q: ConjunctiveQuery, n: int, growth: int = 4, start: int | None = None) -> tuple[DataFrame, list[tuple[int, int]]]:
    """n answers from a first atom cut to ever more rows, and (rows, answers) of each try. The last try has all rows."""
    total, rows, tries = q.atoms[0].df.count(), start or n, []
    while True:
        first = q.atoms[0]
        cut = first if rows >= total else replace(first, df=(first.df if first.where is None else first.df.where(first.where)).limit(rows), where=None)
        out = to_df(plan_full(replace(q, atoms=(cut, *q.atoms[1:])), q.out, (), "early")).limit(n)
        got = out.count()
        tries.append((min(rows, total), got))
        if got >= n or rows >= total:
            return out, tries
        rows *= growth
