"""Space-filling keys. Morton stays in the JVM; Hilbert is a numpy kernel over Arrow, as a fold of 16 steps is interpreted for each row there."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F


def _grid(c: Column, lo: float, hi: float, bits: int) -> Column:
    top = (1 << bits) - 1
    span = hi - lo if hi > lo else 1.0
    return F.greatest(F.lit(0), F.least(F.lit(top), F.floor((c - lo) / span * (1 << bits)))).cast("long")


def hilbert2(x: Column, y: Column, bits: int = 16) -> Column:
    """Place of integer cell (x, y) along the curve: quadrant by quadrant, turning the rest."""
    sides = F.array(*[F.lit(1 << b).cast("long") for b in reversed(range(bits))])
    zero = F.struct(x.cast("long").alias("x"), y.cast("long").alias("y"), F.lit(0).cast("long").alias("h"))
    n1 = F.lit((1 << bits) - 1).cast("long")

    def step(s: Column, side: Column) -> Column:
        rx, ry = (s.x.bitwiseAND(side) > 0).cast("long"), (s.y.bitwiseAND(side) > 0).cast("long")
        h = s.h + side * side * (3 * rx).bitwiseXOR(ry)
        turned = ry == 0
        fx, fy = F.when(turned & (rx == 1), n1 - s.x).otherwise(s.x), F.when(turned & (rx == 1), n1 - s.y).otherwise(s.y)
        return F.struct(F.when(turned, fy).otherwise(fx).alias("x"), F.when(turned, fx).otherwise(fy).alias("y"), h.alias("h"))

    return F.aggregate(sides, zero, step, lambda s: s.h)


def np_hilbert(cells: np.ndarray, bits: int) -> np.ndarray:
    """Keys of integer cells (n, d), d * bits <= 63: Gray code of the transposed index (a published bit-twiddling scheme)."""
    x = cells.astype(np.int64).T.copy()
    d = len(x)
    q = np.int64(1) << (bits - 1)
    while q > 1:
        p = q - 1
        for i in range(d):
            on = (x[i] & q) > 0
            t = np.where(on, 0, (x[0] ^ x[i]) & p)
            x[0] = np.where(on, x[0] ^ p, x[0] ^ t)
            if i:
                x[i] ^= t
        q >>= 1
    for i in range(1, d):
        x[i] ^= x[i - 1]
    t, q = np.zeros_like(x[0]), np.int64(1) << (bits - 1)
    while q > 1:
        t = np.where((x[d - 1] & q) > 0, t ^ (q - 1), t)
        q >>= 1
    x ^= t
    key = np.zeros_like(x[0])
    for b in reversed(range(bits)):
        for i in range(d):
            key = (key << 1) | ((x[i] >> b) & 1)
    return key


def space_key(point: list[Column], lo: list[float], hi: list[float], bits: int | None = None, order: str = "hilbert") -> Column:
    """The key of a point in the workspace [lo, hi]; outside ones are put on its rim."""
    d = len(point)
    used = min(d, 62)
    bits = bits or max(1, min(16, 62 // used))
    grid = [_grid(c, a, b, bits) for c, a, b in zip(point[:used], lo, hi, strict=False)]
    if d == 1:
        return grid[0]
    if order == "morton":
        key = F.lit(0).cast("long")
        for b in range(bits):
            for i, g in enumerate(grid):
                key = key.bitwiseOR(F.shiftleft(F.shiftright(g, b).bitwiseAND(F.lit(1).cast("long")), b * used + used - 1 - i))
        return key
    if order != "hilbert":
        raise ValueError(f"order {order}")
    @F.pandas_udf("long")
    def keyed(*cells: pd.Series) -> pd.Series:
        return pd.Series(np_hilbert(np.stack([c.to_numpy() for c in cells], 1), bits))

    return keyed(*grid)
