"""The L_p family: power distances (the sum before the root) as Columns and as numpy kernels.

Comparisons everywhere use power distances; a root is taken on output only.  For p = infinity the power distance is the maximum.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Metric:
    p: float = 2

    def __post_init__(self):
        if not self.p >= 1:
            raise ValueError("an L_p metric needs p >= 1")

    @property
    def is_max(self) -> bool:
        return math.isinf(self.p)

    def terms(self, gaps: np.ndarray) -> np.ndarray:
        """Per-axis terms of non-negative or signed gaps."""
        if self.p == 2:
            return gaps * gaps
        gaps = np.abs(gaps)
        return gaps if self.p == 1 or self.is_max else gaps**self.p

    def total(self, terms: np.ndarray, axis: int = -1) -> np.ndarray:
        return terms.max(axis=axis, initial=0.0) if self.is_max else terms.sum(axis=axis)

    def join(self, a, b):
        """Combine two partial power distances over disjoint axes."""
        return np.maximum(a, b) if self.is_max else a + b

    def exact(self, p: np.ndarray, q: np.ndarray) -> np.ndarray:
        """Row-wise power distances, summed axis by axis from the left, so that every method rounds alike."""
        out = np.zeros(len(p))
        for k in range(p.shape[1]):
            out = self.join(out, self.terms(p[:, k] - q[:, k]))
        return out

    def rooted(self, power):
        return power if self.p == 1 or self.is_max else power ** (1 / self.p)

    def scaled(self, power: float | np.ndarray, scale: float):
        """The power distance after all coordinates are multiplied by ``scale``."""
        return power * (scale if self.is_max else scale**self.p)


def lp_distance(a: Column, b: Column, p: float = 2, root: bool = True) -> Column:
    """L_p distance of two array columns of equal length; with ``root=False`` the power distance."""
    if math.isinf(p):
        return F.coalesce(F.array_max(F.zip_with(a, b, lambda x, y: F.abs(x - y))), F.lit(0.0))
    term = {1: lambda x, y: F.abs(x - y), 2: lambda x, y: (x - y) * (x - y)}.get(p, lambda x, y: F.pow(F.abs(x - y), F.lit(float(p))))
    total = F.aggregate(F.zip_with(a, b, lambda x, y: term(x, y).cast("double")), F.lit(0.0), lambda acc, t: acc + t)
    return F.pow(total, F.lit(1.0 / p)) if root and p != 1 else total


def sq_l2(a: Column, b: Column) -> Column:
    return lp_distance(a, b, 2, root=False)


def l1(a: Column, b: Column) -> Column:
    return lp_distance(a, b, 1)


def linf(a: Column, b: Column) -> Column:
    return lp_distance(a, b, math.inf)


def box_min_dist_col(lo_a: Column, hi_a: Column, lo_b: Column, hi_b: Column, p: float = 2) -> Column:
    """Power distance between the nearest points of two boxes given by array columns."""
    gap = F.zip_with(F.zip_with(lo_a, hi_b, lambda x, y: x - y), F.zip_with(lo_b, hi_a, lambda x, y: x - y), lambda x, y: F.greatest(x, y, F.lit(0.0)))
    return lp_distance(gap, F.transform(gap, lambda _: F.lit(0.0)), p, root=False)


def box_max_dist_col(lo_a: Column, hi_a: Column, lo_b: Column, hi_b: Column, p: float = 2) -> Column:
    """Power distance between the farthest points of two boxes given by array columns."""
    span = F.zip_with(F.zip_with(hi_a, lo_b, lambda x, y: F.abs(x - y)), F.zip_with(hi_b, lo_a, lambda x, y: F.abs(x - y)), lambda x, y: F.greatest(x, y))
    return lp_distance(span, F.transform(span, lambda _: F.lit(0.0)), p, root=False)


def cell_vector_col(vec: Column, cuts: list[list[float]]) -> Column:
    """1-based segment numbers of an array column in a grid given by its segment edges per axis."""
    return F.array(*[
        F.greatest(F.lit(1), F.least(F.lit(len(c) - 1), F.size(_edges_up_to(vec, k, c))))
        for k, c in enumerate(cuts)
    ])


def _edges_up_to(vec: Column, k: int, cuts: list[float]) -> Column:
    return F.filter(F.array(*map(F.lit, map(float, cuts[:-1]))), lambda e: e <= vec[k])


def pack_key(cells: Column, wide: bool = False) -> Column:
    """Segment numbers as a binary key that sorts like the vector of numbers."""
    digits = 4 if wide else 2
    return F.unhex(F.array_join(F.transform(cells, lambda c: F.lpad(F.hex(c), digits, "0")), ""))
