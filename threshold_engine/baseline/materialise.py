"""Write all answers, then count, sample or list them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..io.sinks import cut_lineage
from ..model.query import ConjunctiveQuery
from ..plan.compile import to_df
from ..plan.planner import plan_full


def materialise(q: ConjunctiveQuery) -> DataFrame:
    return cut_lineage(to_df(plan_full(q, q.out, (), "naive")))


def count_all(q: ConjunctiveQuery) -> DataFrame:
    return to_df(plan_full(q, q.out, (), "naive")).agg(F.count("*").alias("answers"))


def sample_all(q: ConjunctiveQuery, n: int, seed: int) -> DataFrame:
    return materialise(q).orderBy(F.rand(seed)).limit(n)
