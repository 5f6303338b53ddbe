"""Wall time of a query, with a time limit."""

from __future__ import annotations

import threading
import time

from pyspark.sql import DataFrame, Row, SparkSession


def run(fn, repeats: int = 1, timeout_s: float | None = None) -> dict:
    """ms (median of the repeats), rows, timed_out for fn() -> DataFrame, written to a sink that keeps nothing."""
    times, rows, late = [], None, False
    for _ in range(repeats):
        start = time.perf_counter()
        df = fn()
        spark = df.sparkSession
        group = f"timed-{time.monotonic_ns()}"
        timer = None
        if timeout_s is not None:
            timer = threading.Timer(timeout_s, lambda: spark.sparkContext.cancelJobGroup(group))
            timer.start()
        try:
            spark.sparkContext.setJobGroup(group, group, interruptOnCancel=True)
            rows = df.count()
        except Exception:
            if timeout_s is None or time.perf_counter() - start < timeout_s * 0.95:
                raise
            late = True
            break
        finally:
            spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
            if timer:
                timer.cancel()
        times.append((time.perf_counter() - start) * 1000)
    times.sort()
    return {"ms": None if late else times[len(times) // 2], "rows": None if late else rows, "timed_out": late}


def compare(spark: SparkSession, methods: dict, timeout_s: float | None = None) -> DataFrame:
    """One row per method (name -> function giving a DataFrame)."""
    out = [Row(method=name, **run(fn, 1, timeout_s)) for name, fn in methods.items()]
    return spark.createDataFrame(out, "method string, ms double, rows long, timed_out boolean")
