"""Semi-join reduction along a join tree."""

from __future__ import annotations

from pyspark.sql import DataFrame


def shared(a: DataFrame, b: DataFrame) -> list[str]:
    return [c for c in a.columns if c in b.columns]


def reduce_upwards(frames: list[DataFrame], parent: list[int | None], order: list[int]) -> list[DataFrame]:
    """Each parent loses tuples without a partner below; order lists children before parents."""
    out = list(frames)
    for i in order:
        if (p := parent[i]) is not None:
            on = shared(out[p], out[i])
            out[p] = out[p].join(out[i].select(*on).distinct(), on, "left_semi") if on else out[p].join(out[i].limit(1).select(), how="left_semi")
    return out


def full_reduce(frames: list[DataFrame], parent: list[int | None], order: list[int]) -> list[DataFrame]:
    """Upwards, then downwards: every tuple left takes part in an answer."""
    out = reduce_upwards(frames, parent, order)
    for i in reversed(order):
        if (p := parent[i]) is not None and (on := shared(out[p], out[i])):
            out[i] = out[i].join(out[p].select(*on).distinct(), on, "left_semi")
    return out
