"""What a physical plan does."""

from __future__ import annotations

import re
from collections import Counter

from pyspark.sql import DataFrame

_NODE = re.compile(r"^[\s:+\-|]*(?:\*\(\d+\) )?([A-Z]\w+)", re.M)


def plan_nodes(df: DataFrame) -> Counter:
    """Physical operators of the plan before adaptive changes, with how often they occur."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return Counter(_NODE.findall(text.split("== Initial Plan ==")[-1]))


def exchanges(df: DataFrame) -> int:
    return sum(n for name, n in plan_nodes(df).items() if name == "Exchange")


def shuffle_totals(spark) -> dict[str, int]:
    """Bytes and rows written to shuffles, bytes spilled, and tasks, by all stages that the status store still has."""
    store = spark.sparkContext._jsc.sc().statusStore()
    none = spark.sparkContext._jvm.java.util.ArrayList()
    out = {"shuffle_write": 0, "shuffle_rows": 0, "disk_spill": 0, "tasks": 0}
    stages = store.stageList(none, False, False, spark.sparkContext._gateway.new_array(spark.sparkContext._jvm.double, 0), none)
    for i in range(stages.size()):
        s = stages.apply(i)
        out["shuffle_write"] += s.shuffleWriteBytes()
        out["shuffle_rows"] += s.shuffleWriteRecords()
        out["disk_spill"] += s.diskBytesSpilled()
        out["tasks"] += s.numCompleteTasks()
    return out
