"""Curve keys and boxes over coordinate columns in [0, 1]."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F


def cell_of(x: Column, bits: int) -> Column:
    """The cell of a coordinate among 2^bits equal ones."""
    top = (1 << bits) - 1
    return F.greatest(F.lit(0), F.least(F.lit(top), F.floor(x * (1 << bits)))).cast("long")


def zkey(coords: Sequence[str], bits: int | None = None) -> Column:
    """Z-order key: the bits of all coordinates in turn, the first coordinate's first."""
    d = len(coords)
    bits = bits or min(16, 62 // d) or 1
    cells = [cell_of(F.col(c), bits) for c in coords]
    key = F.lit(0).cast("long")
    for b in range(bits):
        for j, c in enumerate(cells):
            if (at := b * d + (d - 1 - j)) < 63:
                key = key.bitwiseOR(F.shiftleft(F.shiftright(c, b).bitwiseAND(F.lit(1).cast("long")), at))
    return key


def zkey_sql(coords: Sequence[str], bits: int | None = None) -> str:
    d = len(coords)
    bits = bits or min(16, 62 // d) or 1
    top = (1 << bits) - 1
    cells = [f"CAST(greatest(0, least({top}, floor({c} * {1 << bits}))) AS BIGINT)" for c in coords]
    return " | ".join(f"((({c} >> {b}) & 1) << {b * d + d - 1 - j})" for b in range(bits) for j, c in enumerate(cells))


def hilbert_key(coords: Sequence[str], bits: int | None = None) -> Column:
    """Hilbert key by an Arrow function: the bit loop of the curve has state that expressions lack."""
    d = len(coords)
    bits = bits or min(16, 62 // d) or 1

    @F.pandas_udf("long")
    def key(*cells: pd.Series) -> pd.Series:
        x = [c.to_numpy().astype(np.int64).copy() for c in cells]
        q = 1 << (bits - 1)
        while q > 1:  # undo excess work of the Gray code, axis by axis
            p = q - 1
            for i in range(d):
                hit = (x[i] & q) > 0
                swap = np.where(hit, 0, (x[0] ^ x[i]) & p)
                x[0] = np.where(hit, x[0] ^ p, x[0] ^ swap)
                x[i] = x[i] ^ swap
            q >>= 1
        for i in range(1, d):
            x[i] = x[i] ^ x[i - 1]
        turn = np.zeros_like(x[0])
        q = 1 << (bits - 1)
        while q > 1:
            turn = np.where((x[d - 1] & q) > 0, turn ^ (q - 1), turn)
            q >>= 1
        out = np.zeros_like(turn)
        for b in range(bits - 1, -1, -1):
            for i in range(d):
                out = out << 1 | (((x[i] ^ turn) >> b) & 1)
        return pd.Series(out)

    return key(*[cell_of(F.col(c), bits) for c in coords])


def log_volume(lo: Sequence[str], hi: Sequence[str], floors: Sequence[float]) -> Column:
    """Natural log of a box's volume, each side at least its floor."""
    total = F.lit(0.0)
    for a, b, e in zip(lo, hi, floors):
        total = total + F.log(F.greatest(F.col(b) - F.col(a), F.lit(float(e))))
    return total


def box_contains(coords: Sequence[Column], lo: Sequence[Column], hi: Sequence[Column]) -> Column:
    inside = F.lit(True)
    for x, a, b in zip(coords, lo, hi):
        inside = inside & x.between(a, b)
    return inside


def squared_distance(a: Sequence[Column], b: Sequence[Column]) -> Column:
    total = F.lit(0.0)
    for x, y in zip(a, b):
        total = total + (x - y) * (x - y)
    return total
