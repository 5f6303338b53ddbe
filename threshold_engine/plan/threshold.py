"""How many witnesses a group needs."""

from __future__ import annotations


def witness_bound(lo: int, hi: int | None) -> int:
    """One more than a finite upper bound, else the lower bound. A lower bound of 0 asks for the same as 1."""
    if lo < 0 or (hi is not None and hi < 0):
        raise ValueError("bounds can't be negative")
    return hi + 1 if hi is not None else max(lo, 1)


def classify(lo: int, hi: int | None) -> str:
    """contradiction, trivial, none (no member at all), optional (zero members allowed) or quantified."""
    if hi is not None and lo > hi:
        return "contradiction"
    if lo == 0:
        return "trivial" if hi is None else "none" if hi == 0 else "optional"
    return "quantified"
