"""Making this package known to Python workers."""

from __future__ import annotations

import os

from pyspark.sql import SparkSession

PACKAGE_ROOT = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


def ship_package(spark: SparkSession) -> None:
    """Let workers import this package where their PYTHONPATH doesn't have it; on a cluster the path is a shared or shipped one."""
    env = spark.sparkContext.environment
    have = [p for p in (env.get("PYTHONPATH"), os.environ.get("PYTHONPATH")) if p]
    if PACKAGE_ROOT not in ":".join(have).split(":"):
        env["PYTHONPATH"] = ":".join([PACKAGE_ROOT, *have])
