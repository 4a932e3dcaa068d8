"""Distances between a vector column and a point (M1-M7), as Columns and as array kernels."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def point(q: Sequence[float] | Column) -> Column:
    return q if isinstance(q, Column) else F.array(*[F.lit(float(x)) for x in q])


def _gaps(v: Column, q, w, power) -> Column:
    q = point(q)
    gaps = F.zip_with(v, q, lambda a, b: power(F.abs(a - b)))
    return gaps if w is None else F.zip_with(gaps, point(w), lambda g, x: g * x)


def _sum(values: Column) -> Column:
    return F.aggregate(values, F.lit(0.0), lambda a, x: a + x)


def minkowski(v: Column, q, s: float = 2, w=None) -> Column:
    """The s-th root of the weighted sum of s-th powers of the gaps."""
    if s == 1:
        return _sum(_gaps(v, q, w, lambda g: g))
    if s == 2:
        return F.sqrt(l2_squared(v, q, w))
    return F.pow(rootless(v, q, s, w), F.lit(1 / s))


def l2_squared(v: Column, q, w=None) -> Column:
    return _sum(_gaps(v, q, w, lambda g: g * g))


def rootless(v: Column, q, s: float, w=None) -> Column:
    """Minkowski without its root: the same order at less cost."""
    return _sum(_gaps(v, q, w, lambda g: F.pow(g, F.lit(float(s)))))


def chebyshev(v: Column, q, w=None) -> Column:
    return F.array_max(_gaps(v, q, w, lambda g: g))


@dataclass(frozen=True)
class Metric:
    """``name`` is l1, l2, l2sq, linf or ls (with s); sums of powers unless linf; rooted for l2 and ls."""

    name: str
    s: float = 2.0

    @property
    def power(self) -> float:
        return {"l1": 1.0, "l2": 2.0, "l2sq": 2.0}.get(self.name, self.s)

    @property
    def additive(self) -> bool:
        """Whether the distance itself is a sum over dimensions."""
        return self.name in ("l1", "l2sq")

    def column(self, v: Column, q, w=None) -> Column:
        if self.name == "linf":
            return chebyshev(v, q, w)
        if self.name == "l2sq":
            return l2_squared(v, q, w)
        return minkowski(v, q, self.power, w)

    def parts(self, gaps: np.ndarray, w: np.ndarray | None) -> np.ndarray:
        """What each dimension's gap adds."""
        g = gaps if self.name == "linf" or self.power == 1 else gaps**self.power
        return g if w is None else g * w

    def close(self, total: np.ndarray) -> np.ndarray:
        """From the collected parts to the distance."""
        return total ** (1 / self.power) if self.name in ("l2", "ls") else total

    def array(self, v: np.ndarray, q: np.ndarray, w: np.ndarray | None = None) -> np.ndarray:
        parts = self.parts(np.abs(v - q), w)
        return self.close(parts.max(1) if self.name == "linf" else parts.sum(1))


L1, L2, L2SQ, LINF = Metric("l1"), Metric("l2"), Metric("l2sq"), Metric("linf")


def ls(s: float) -> Metric:
    if s < 1:
        raise ValueError("Minkowski needs s >= 1")
    return Metric("ls", s)
