"""Many integers as one value, in few bytes."""

from __future__ import annotations

import numpy as np


def pack(a: np.ndarray) -> bytes:
    """Integers by their bytes, all lowest ones first, without high bytes that all of them leave empty; the width stands in front."""
    a = np.ascontiguousarray(a, "<i8")
    width = 8 if not len(a) or a.min() < 0 else max(1, (int(a.max()).bit_length() + 7) // 8)
    return bytes([width]) + a.view("u1").reshape(-1, 8)[:, :width].T.tobytes()


def unpack(packed) -> np.ndarray:
    raw = np.frombuffer(packed, "u1")
    width = int(raw[0])
    out = np.zeros(((len(raw) - 1) // width, 8), "u1")
    out[:, :width] = raw[1:].reshape(width, -1).T
    return out.view("<i8").ravel()
