"""Hilbert keys: an unrolled expression in two dimensions, a vectorised Arrow function above."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F


def _flip(x: np.ndarray, bits: int) -> np.ndarray:
    """Cells (n, d) -> Hilbert transpose (n, d), by undoing excess work from the top bit down and Gray coding."""
    x = x.astype(np.int64).copy()
    d = x.shape[1]
    for b in range(bits - 1, 0, -1):
        low, bit = (1 << b) - 1, 1 << b
        for i in range(d):
            on = (x[:, i] & bit) != 0
            swap = np.where(on, 0, (x[:, 0] ^ x[:, i]) & low)
            x[:, 0] ^= np.where(on, low, swap)
            x[:, i] ^= swap
    for i in range(1, d):
        x[:, i] ^= x[:, i - 1]
    t = np.zeros(len(x), np.int64)
    for b in range(bits - 1, 0, -1):
        t ^= np.where(x[:, d - 1] & (1 << b), (1 << b) - 1, 0)
    return x ^ t[:, None]


def keys(cells: np.ndarray, bits: int) -> np.ndarray:
    """Hilbert index of integer cells; d * bits at most 62."""
    flat, out = _flip(cells, bits), np.zeros(len(cells), np.int64)
    for b in range(bits - 1, -1, -1):
        for i in range(cells.shape[1]):
            out = out << 1 | (flat[:, i] >> b & 1)
    return out


def column(cols: list[Column], bits: int) -> Column:
    if len(cols) * bits > 62:
        raise ValueError("Hilbert keys are kept to 62 bits; use fewer bits an axis")

    @F.pandas_udf("long")
    def many(*axes: pd.Series) -> pd.Series:
        return pd.Series(keys(np.stack([a.to_numpy(np.int64) for a in axes], axis=1), bits))

    return many(*cols) if len(cols) != 2 else _plane(cols[0].cast("long"), cols[1].cast("long"), bits)


def _plane(x: Column, y: Column, bits: int) -> Column:
    """Two dimensions within code generation: fold over the bits with the turned coordinates as state."""
    start = F.struct(x.alias("x"), y.alias("y"), F.lit(0).cast("long").alias("h"))

    def step(s: Column, b: Column) -> Column:
        side = F.expr("1L")
        rx = F.call_function("shiftright", s["x"], b).bitwiseAND(side)
        ry = F.call_function("shiftright", s["y"], b).bitwiseAND(side)
        h = F.shiftleft(s["h"], 2).bitwiseOR((rx * 3).bitwiseXOR(ry))
        mask = F.call_function("shiftleft", side, b) - 1
        lx, ly = s["x"].bitwiseAND(mask), s["y"].bitwiseAND(mask)
        tx = F.when((ry == 0) & (rx == 1), mask - lx).otherwise(lx)
        ty = F.when((ry == 0) & (rx == 1), mask - ly).otherwise(ly)
        return F.struct(F.when(ry == 0, ty).otherwise(tx).alias("x"), F.when(ry == 0, tx).otherwise(ty).alias("y"), h.alias("h"))

    return F.aggregate(F.sequence(F.lit(bits - 1), F.lit(0), F.lit(-1)), start, step, lambda s: s["h"])
