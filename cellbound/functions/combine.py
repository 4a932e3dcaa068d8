"""Functions that combine distances; all are monotone in every argument."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def ladder(weights: Sequence[float]) -> list[tuple[float, tuple[int, ...]]]:
    """Weighted max or min as a sum over prefixes of the arguments in order of falling weight: (coefficient, prefix)."""
    order = sorted(range(len(weights)), key=lambda i: -weights[i])
    w = [weights[i] for i in order] + [0.0]
    return [((r + 1) * (w[r] - w[r + 1]), tuple(order[: r + 1])) for r in range(len(order)) if w[r] > w[r + 1]]


@dataclass(frozen=True)
class Combiner:
    """``kind`` is and (max), or (min), avg, wand, wor (weighted max and min) or custom."""

    kind: str
    weights: tuple[float, ...] | None = None
    column_fn: Callable[[list[Column]], Column] | None = None
    array_fn: Callable[[list[np.ndarray]], np.ndarray] | None = None

    @staticmethod
    def avg(weights: Sequence[float]) -> "Combiner":
        total = sum(weights)
        if total <= 0 or min(weights) < 0:
            raise ValueError("weights must be non-negative and not all zero")
        return Combiner("avg", tuple(x / total for x in weights))

    @staticmethod
    def weighted(kind: str, weights: Sequence[float]) -> "Combiner":
        total = sum(weights)
        return Combiner({"and": "wand", "or": "wor"}[kind], tuple(x / total for x in weights))

    @staticmethod
    def custom(column_fn, array_fn) -> "Combiner":
        """A user's function; that it is monotone is the caller's promise, ``is_monotone`` tests it."""
        return Combiner("custom", None, column_fn, array_fn)

    def for_count(self, n: int) -> tuple[float, ...]:
        return self.weights if self.weights is not None else (1 / n,) * n

    def columns(self, xs: list[Column]) -> Column:
        one = lambda f, ys: ys[0] if len(ys) == 1 else f(*ys)
        if self.kind == "and":
            return one(F.greatest, xs)
        if self.kind == "or":
            return one(F.least, xs)
        if self.kind == "custom":
            return self.column_fn(xs)
        if self.kind == "avg":
            terms = [F.lit(w) * x for w, x in zip(self.for_count(len(xs)), xs)]
        else:
            f = F.greatest if self.kind == "wand" else F.least
            terms = [F.lit(c) * one(f, [xs[i] for i in p]) for c, p in ladder(self.for_count(len(xs)))]
        total = terms[0]
        for t in terms[1:]:
            total = total + t
        return total

    def arrays(self, xs: list[np.ndarray]) -> np.ndarray:
        if self.kind == "and":
            return np.maximum.reduce(xs)
        if self.kind == "or":
            return np.minimum.reduce(xs)
        if self.kind == "custom":
            return self.array_fn(xs)
        if self.kind == "avg":
            return sum(w * x for w, x in zip(self.for_count(len(xs)), xs))
        f = np.maximum.reduce if self.kind == "wand" else np.minimum.reduce
        return sum(c * f([xs[i] for i in p]) for c, p in ladder(self.for_count(len(xs))))

    def is_monotone(self, m: int, tries: int = 200, seed: int = 0) -> bool:
        """No counter-example among random pairs of ordered arguments."""
        g = np.random.default_rng(seed)
        low = g.exponential(size=(m, tries))
        high = low + g.exponential(size=(m, tries)) * g.integers(0, 2, (m, tries))
        return bool((self.arrays([*low]) <= self.arrays([*high]) + 1e-12).all())


AND, OR, AVG = Combiner("and"), Combiner("or"), Combiner("avg")
GEOMEAN = Combiner.custom(lambda xs: F.exp(sum((F.log(x) for x in xs[1:]), F.log(xs[0])) / len(xs)), lambda xs: np.exp(sum(np.log(np.maximum(x, 1e-300)) for x in xs) / len(xs)))
