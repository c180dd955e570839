"""Space-filling curve keys of points: Hilbert or bit interleaving, over equi-depth cells."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def hilbert_numbers(cells: np.ndarray, bits: int) -> np.ndarray:
    """Hilbert index of integer cells (rows are points), all rows in step: Gray decoding of rotated bit planes."""
    x = cells.T.astype(np.int64).copy()
    d = len(x)
    for b in range(bits - 1, 0, -1):
        q, p = 1 << b, (1 << b) - 1
        for i in range(d):
            high = (x[i] & q) != 0
            swap = (x[0] ^ x[i]) & p
            x[0] ^= np.where(high, p, swap)
            x[i] ^= np.where(high, 0, swap)
    for i in range(1, d):
        x[i] ^= x[i - 1]
    t = np.zeros_like(x[0])
    for b in range(bits - 1, 0, -1):
        t ^= np.where(x[d - 1] & (1 << b), (1 << b) - 1, 0)
    return interleaved((x ^ t).T, bits)


def interleaved(cells: np.ndarray, bits: int) -> np.ndarray:
    out = np.zeros(len(cells), np.int64)
    for b in range(bits - 1, -1, -1):
        for i in range(cells.shape[1]):
            out = out << 1 | cells[:, i] >> b & 1
    return out


def edges_of(points: DataFrame, d: int, bits: int) -> list[list[float]]:
    """Equi-depth cell edges of each dimension, from one approximate pass."""
    shares = [k / (1 << bits) for k in range(1, 1 << bits)]
    row = points.agg(*(F.percentile_approx(f"x{i + 1}", shares).alias(f"e{i}") for i in range(d))).first()
    return [[float(v) for v in (e or [])] for e in row]


def curve_key(names: list[str], edges: list[list[float]], bits: int, kind: str = "hilbert") -> Column:
    grid = [np.array(e) for e in edges]

    def key(frame: pd.DataFrame) -> pd.Series:
        cells = np.stack([np.minimum(np.searchsorted(g, frame.iloc[:, i].astype(float), "right"), (1 << bits) - 1) for i, g in enumerate(grid)], 1)
        return pd.Series(hilbert_numbers(cells, bits) if kind == "hilbert" else interleaved(cells, bits) if kind == "zorder" else np.zeros(len(frame), np.int64))

    return F.pandas_udf(key, "long")(F.struct(*names))


def zorder_column(names: list[str], edges: list[list[float]], bits: int) -> Column:
    """The bit-interleaved key as one Column, without Python workers."""
    cells = [sum((F.when(F.col(n).cast("double") >= F.lit(e), 1).otherwise(0) for e in grid), F.lit(0)) for n, grid in zip(names, edges, strict=True)]
    cells = [F.least(c, F.lit((1 << bits) - 1)).cast("long") for c in cells]
    d, parts = len(cells), []
    for b in range(bits):
        for i, c in enumerate(cells):
            parts.append(F.shiftleft(F.shiftright(c, b).bitwiseAND(F.lit(1).cast("long")), b * d + d - 1 - i))
    return sum(parts[1:], parts[0])
