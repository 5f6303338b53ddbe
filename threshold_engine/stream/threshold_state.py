"""Threshold queries over streams: each key keeps at most t witnesses as state, then only a flag."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..plan.threshold import witness_bound


def stream_threshold(rows: DataFrame, x: str, y: str, lo: int) -> DataFrame:
    """(x, at_batch_members): each key once, as soon as it has its lo-th distinct y. x and y are bigint."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        done, kept = state.get if state.exists else (False, [])
        if done:
            return
        have = set(kept)
        for b in batches:
            if len(have) < lo:
                have.update(int(v) for v in b[y].dropna().unique()[: lo + len(have)])
        if len(have) >= lo:
            state.update((True, []))
            yield pd.DataFrame({x: [key[0]], "members": [lo]})
        else:
            state.update((False, sorted(have)))

    return rows.select(x, y).where(F.col(x).isNotNull()).groupBy(x).applyInPandasWithState(step, f"{x} bigint, members int", "done boolean, kept array<bigint>", "append", GroupStateTimeout.NoTimeout)


def stream_prune(rows: DataFrame, x: str, y: str, t: int) -> DataFrame:
    """(x, y): the first t different y of each key, as they come; of those that come in one micro-batch, the smallest ones."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        kept = list(state.get[0]) if state.exists else []
        new: list[int] = []
        for b in batches:  # a group may come in several pieces, so a later one can hold smaller values
            new = sorted({*new, *(int(v) for v in b[y].unique())}.difference(kept))[: t - len(kept)]
        state.update((kept + new,))
        if new:
            yield pd.DataFrame({x: [key[0]] * len(new), y: new})

    return rows.select(x, y).dropna().groupBy(x).applyInPandasWithState(step, f"{x} bigint, {y} bigint", "kept array<bigint>", "append", GroupStateTimeout.NoTimeout)


#: So many window lengths share their state.
SPAN = 32


def _least(start: np.ndarray, x: np.ndarray, y: np.ndarray, none: np.ndarray, t: int) -> tuple[np.ndarray, ...]:
    """The t least different y of each x in each window; one row without a y (none) stays beside them."""
    order = np.lexsort((y, none, x, start))
    start, x, y, none = start[order], x[order], y[order], none[order]
    group = np.ones(len(x), bool)
    group[1:] = (start[1:] != start[:-1]) | (x[1:] != x[:-1])
    first = group.copy()
    first[1:] |= (none[1:] != none[:-1]) | (y[1:] != y[:-1])
    start, x, y, none, group = start[first], x[first], y[first], none[first], group[first]
    at = np.arange(len(x))
    rank = at - np.maximum.accumulate(np.where(group, at, 0))
    keep = none | (rank < t)
    return start[keep], x[keep], y[keep], none[keep]


def bounded_windows(rows: DataFrame, x: str, y: str, lo: int, hi: int | None, window, ts: str = "ts", late: str = "0 seconds", buckets: int = 64) -> DataFrame:
    """(x, start, end, n): event-time windows in which x has lo to hi distinct y, once the watermark has closed them.

    n is the number of distinct y, counted up to the bound that decides: no window keeps more witnesses of an x than that
    (lo, or hi + 1), and none is kept after its end. Rows that come when the watermark has passed them are late and don't
    count. x and y are bigint. The x and windows of SPAN window lengths share their state in so many buckets, since a call of
    Python for each x or window costs far more than its rows do; a micro-batch rewrites the buckets that it has rows of.
    """
    t = witness_bound(lo, hi)
    marked = rows.withWatermark(ts, late).select(F.col(x).alias("x"), F.col(y).alias("y"), ts, window.alias("w")).where("x is not null" if lo == 0 else "x is not null and y is not null")
    ready = marked.select("x", F.coalesce("y", F.lit(0).cast("bigint")).alias("y"), F.col("y").isNull().alias("none"), ts, F.unix_micros("w.start").alias("start"), F.unix_micros("w.end").alias("end"), F.pmod(F.xxhash64("x"), F.lit(buckets)).alias("bucket"))
    ready = ready.select("*", (F.col("end") - F.col("start")).alias("length")).withColumn("span", F.expr(f"start div ({SPAN} * length)"))

    kinds = ("i8", "i8", "i8", "?")

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        length = key[2]
        held = [np.frombuffer(b, kind) for b, kind in zip(state.get, kinds)] if state.exists else [np.empty(0, kind) for kind in kinds]
        mark = state.getCurrentWatermarkMs()
        parts, waiting = [held], 0
        for b in batches if not state.hasTimedOut else ():
            b = b[(b["start"] + length) // 1000 > mark]  # what comes to a closed window is late
            parts.append([b[c].to_numpy(kind) for c, kind in zip(("start", "x", "y", "none"), kinds)])
            waiting += len(b)
            if waiting > max(100_000, len(parts[0][0])):
                parts, waiting = [_least(*map(np.concatenate, zip(*parts)), t)], 0
        start, x, y, none = _least(*map(np.concatenate, zip(*parts)), t)
        over = (start + length) // 1000 <= mark
        if over.all():
            if state.exists:
                state.remove()
        else:
            state.update(tuple(a[~over].tobytes() for a in (start, x, y, none)))
            state.setTimeoutTimestamp(max(int(start[~over].min() + length) // 1000 - 1, mark + 1))
        if over.any():
            start, x, none = start[over], x[over], none[over]
            first = np.flatnonzero(np.append(True, (start[1:] != start[:-1]) | (x[1:] != x[:-1])))
            n = np.add.reduceat(~none, first, dtype="i8")
            fits = (n >= lo) & (n <= (t if hi is None else hi))
            if fits.any():
                yield pd.DataFrame({"x": x[first][fits], "start": start[first][fits], "end": start[first][fits] + length, "n": n[fits]})

    closed = ready.groupBy("bucket", "span", "length").applyInPandasWithState(step, "x bigint, start bigint, end bigint, n bigint", "start binary, x binary, y binary, none binary", "append", GroupStateTimeout.EventTimeTimeout)
    return closed.select(F.col("x").alias(x), F.timestamp_micros("start").alias("start"), F.timestamp_micros("end").alias("end"), "n")
