"""Predicates of boxes and balls over node boxes and points, and keys along space-filling curves."""

from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F


def every(conditions: list[Column]) -> Column:
    return reduce(lambda a, b: a & b, conditions)


def holds(d: int, point: str = "c", lo: str = "lo", hi: str = "hi") -> Column:
    """Whether a point lies in a closed box."""
    return every([F.col(f"{point}{i}").between(F.col(f"{lo}{i}"), F.col(f"{hi}{i}")) for i in range(d)])


def meets(d: int, node: str = "b_", lo: str = "lo", hi: str = "hi") -> Column:
    return every([(F.col(f"{node}lo{i}") <= F.col(f"{hi}{i}")) & (F.col(f"{node}hi{i}") >= F.col(f"{lo}{i}")) for i in range(d)])


def inside(d: int, node: str = "b_", lo: str = "lo", hi: str = "hi") -> Column:
    return every([(F.col(f"{node}lo{i}") >= F.col(f"{lo}{i}")) & (F.col(f"{node}hi{i}") <= F.col(f"{hi}{i}")) for i in range(d)])


class Box:
    """Relation of a closed box (columns lo*, hi*) to node boxes and points."""

    def __init__(self, d: int):
        self.d = d

    def meets(self) -> Column:
        return meets(self.d)

    def inside(self) -> Column:
        return inside(self.d)

    def holds(self) -> Column:
        return holds(self.d)


class Ball(Box):
    """Relation of a ball (columns m0.. for its centre, r) to node boxes and points, by squared distances."""

    def _sum(self, parts: list[Column]) -> Column:
        return reduce(lambda a, b: a + b, [p.cast("double") * p for p in parts])

    def meets(self) -> Column:
        return self._sum([F.greatest(F.col(f"b_lo{i}") - F.col(f"m{i}"), F.lit(0), F.col(f"m{i}") - F.col(f"b_hi{i}")) for i in range(self.d)]) <= F.col("r").cast("double") * F.col("r")

    def inside(self) -> Column:
        return self._sum([F.greatest(F.abs(F.col(f"b_lo{i}") - F.col(f"m{i}")), F.abs(F.col(f"b_hi{i}") - F.col(f"m{i}"))) for i in range(self.d)]) <= F.col("r").cast("double") * F.col("r")

    def holds(self) -> Column:
        return self._sum([F.col(f"c{i}") - F.col(f"m{i}") for i in range(self.d)]) <= F.col("r").cast("double") * F.col("r")


def interleaved(cells: list[Column], bits: int) -> Column:
    """Z-order key; the first axis has the higher bit of each pair."""
    d = len(cells)
    parts = [F.shiftleft(F.shiftright(c, b).bitwiseAND(F.lit(1).cast("bigint")), b * d + d - 1 - i) for i, c in enumerate(cells) for b in range(bits)]
    return reduce(lambda a, b: a.bitwiseOR(b), parts)


def cell(value: Column, lo: int, hi: int, bits: int) -> Column:
    """Unit cell of a coordinate in 2**bits cells over [lo, hi], in integers."""
    return F.call_function("div", (value - lo) * (1 << bits), F.lit(hi - lo + 1).cast("bigint")).cast("bigint")


def hilbert(cells: list[Column], bits: int) -> Column:
    """Key along a Hilbert curve, by rotations of the cell bits (vectorised)."""
    d = len(cells)

    def key(*columns: pd.Series) -> pd.Series:
        x = [c.to_numpy(np.int64).copy() for c in columns]
        q = 1 << (bits - 1)
        while q > 1:
            p = q - 1
            for i in range(d):
                flip = (x[i] & q) != 0
                swap = np.where(flip, 0, (x[0] ^ x[i]) & p)
                x[0] = np.where(flip, x[0] ^ p, x[0] ^ swap)
                x[i] ^= swap if i else 0
            q >>= 1
        for i in range(1, d):
            x[i] ^= x[i - 1]
        t = np.zeros_like(x[0])
        q = 1 << (bits - 1)
        while q > 1:
            t ^= np.where(x[d - 1] & q, q - 1, 0)
            q >>= 1
        x = [c ^ t for c in x]
        out = np.zeros_like(t)
        for b in range(bits - 1, -1, -1):
            for i in range(d):
                out = (out << 1) | ((x[i] >> b) & 1)
        return pd.Series(out)

    return F.pandas_udf("bigint")(key)(*cells)
