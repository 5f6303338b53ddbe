"""Delays of an enumeration."""

from __future__ import annotations

import time

import numpy as np


def delays(answers, most: int | None = None) -> dict[str, float]:
    """Seconds until the first answer, and the largest and 99th percentile gap between answers, over an iterator."""
    start = last = time.perf_counter()
    first, gaps, n = None, [], 0
    for _ in answers:
        now = time.perf_counter()
        if first is None:
            first = now - start
        else:
            gaps.append(now - last)
        last, n = now, n + 1
        if most is not None and n >= most:
            break
    g = np.array(gaps or [0.0])
    return {"answers": n, "preprocessing_s": first or 0.0, "max_gap_s": float(g.max()), "p99_gap_s": float(np.percentile(g, 99))}
