"""Bounds of query distances from cell codes (V5-V7, V10, O1-O13, MF3), as programs over arrays of codes.

A program is a tree: a *lookup* adds up (or takes the greatest of) precomputed per-slice numbers, one table for
one term or for all references of a feature at once; a *combine* node applies a monotone function to bounds below it.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from cellbound.functions.combine import Combiner
from cellbound.functions.metrics import Metric
from cellbound.functions.normalise import IDENTITY, Normaliser
from cellbound.operators.grid import Grid
from cellbound.plans.model import ComplexQuery, FeatureTerm
from cellbound.plans.planner import ABORT, CAP, PLAIN, TABLES, choose_strategy, reference_order, restructure, square_under_minmax

#: Dimensions that are looked up before partial sums are compared with a threshold.
DIM_BLOCK = 16


def slice_gaps(grid: Grid, q: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Least and greatest distance of each coordinate of ``q`` to each slice."""
    q = np.asarray(q, np.float64)[:, None]
    near = np.maximum(np.maximum(grid.low - q, q - grid.high), 0)
    far = np.maximum(np.abs(q - grid.low), np.abs(q - grid.high))
    return near, far


def term_tables(grid: Grid, term: FeatureTerm) -> tuple[np.ndarray, np.ndarray]:
    """What each (dimension, slice) adds to the bounds of one term (V7)."""
    near, far = slice_gaps(grid, term.point)
    w = None if term.dim_weights is None else np.array(term.dim_weights)[:, None]
    return term.metric.parts(near, w), term.metric.parts(far, w)


def joint_tables(grid: Grid, terms: list[FeatureTerm], combine: Combiner) -> tuple[np.ndarray, np.ndarray]:
    """The same, combined over all references: sums with weights, or maxima."""
    low = high = None
    for w, t in zip(combine.for_count(len(terms)), terms):
        a, b = term_tables(grid, t)
        if combine.kind == "avg":
            a, b = w * a, w * b
            low, high = (a, b) if low is None else (low + a, high + b)
        else:
            low, high = (a, b) if low is None else (np.maximum(low, a), np.maximum(high, b))
    return low, high


@dataclass
class Work:
    """Counters of one evaluation (K6, K7)."""

    lookups: int = 0
    skipped: int = 0


class Lookup:
    def __init__(self, feature: str, low: np.ndarray, high: np.ndarray, metric: Metric, norm: Normaliser = IDENTITY, largest: bool = False):
        self.feature, self.low, self.high, self.metric, self.norm, self.largest = feature, low, high, metric, norm, largest
        self.dims = np.arange(low.shape[0])

    def _collect(self, table: np.ndarray, codes: np.ndarray) -> np.ndarray:
        found = table[self.dims[None, :], codes]
        return found.max(1) if self.largest else found.sum(1)

    def _close(self, total: np.ndarray) -> np.ndarray:
        return self.norm.apply(self.metric.close(total))

    def lower(self, codes: dict[str, np.ndarray], work: Work, cap: float = np.inf) -> np.ndarray:
        c = codes[self.feature]
        work.lookups += c.size
        if not np.isfinite(cap) or len(c) == 0:
            return self._close(self._collect(self.low, c))
        # partial sums and maxima only grow: rows past the cap need no more dimensions
        total, alive = np.zeros(len(c)), np.arange(len(c))
        for a in range(0, len(self.dims), DIM_BLOCK):
            part = self.low[self.dims[None, a : a + DIM_BLOCK], c[alive, a : a + DIM_BLOCK]]
            total[alive] = np.maximum(total[alive], part.max(1)) if self.largest else total[alive] + part.sum(1)
            alive = alive[self._close(total[alive]) <= cap]
            work.skipped += (len(c) - len(alive)) * min(DIM_BLOCK, max(len(self.dims) - a - DIM_BLOCK, 0))
            if not len(alive):
                break
        return self._close(total)

    def upper(self, codes: dict[str, np.ndarray], work: Work) -> np.ndarray:
        work.lookups += codes[self.feature].size
        return self._close(self._collect(self.high, codes[self.feature]))

    @property
    def floor(self) -> float:
        """The least value that this node can take."""
        return float(self.norm.apply(0.0))

    @property
    def expected(self) -> float:
        """The value for a typical object: slices hold equally many, so each dimension adds its slices' mean."""
        mean = ((self.low + self.high) / 2).mean(1)
        return float(self._close(np.array([mean.max() if self.largest else mean.sum()]))[0])


class Combine:
    def __init__(self, combiner: Combiner, parts: list):
        self.combiner, self.parts = combiner, parts

    def upper(self, codes, work: Work) -> np.ndarray:
        return self.combiner.arrays([p.upper(codes, work) for p in self.parts])

    def lower(self, codes, work: Work, cap: float = np.inf) -> np.ndarray:
        kind, n = self.combiner.kind, len(self.parts)
        if not np.isfinite(cap) or n == 1 or kind not in ("avg", "and", "or"):
            return self.combiner.arrays([p.lower(codes, work) for p in self.parts])
        rows = len(next(iter(codes.values())))
        if kind == "or":  # every part counts, but none needs to be followed beyond the least so far
            best = np.full(rows, np.inf)
            for p in self.parts:
                best = np.minimum(best, p.lower(codes, work, cap))
            return best
        weights = self.combiner.for_count(n)
        order = reference_order(list(weights), [p.expected for p in self.parts]) if kind == "avg" else range(n)
        floors = [weights[i] * self.parts[i].floor for i in order]
        rest = np.append(np.cumsum(floors[::-1])[::-1][1:], 0.0)  # what the parts still to come add at least
        total = np.zeros(rows) if kind == "avg" else np.full(rows, -np.inf)
        alive = np.arange(rows)
        for step, i in enumerate(order):
            some = {f: c[alive] for f, c in codes.items()}
            x = self.parts[i].lower(some, work)
            total[alive] = total[alive] + weights[i] * x if kind == "avg" else np.maximum(total[alive], x)
            passed = total[alive] + (rest[step] if kind == "avg" else 0)
            work.skipped += int((passed > cap).sum()) * (n - step - 1)
            alive = alive[passed <= cap]
            if not len(alive):
                break
        if kind == "avg":
            gone = np.ones(rows, bool)
            gone[alive] = False
            total[gone] = np.inf
        return total

    @property
    def floor(self) -> float:
        return float(self.combiner.arrays([np.array([p.floor]) for p in self.parts])[0])

    @property
    def expected(self) -> float:
        return float(self.combiner.arrays([np.array([p.expected]) for p in self.parts])[0])


def compile_bounds(query: ComplexQuery, grids: dict[str, Grid], optimise: bool = True, strategy: str | None = None):
    """(program, strategy by group): the query's bounds with as little work per object as its functions allow."""
    if optimise and not strategy:
        query = restructure(query) or query
    chosen: dict[str, str] = {}
    parts = []
    for o in query.objects:
        terms = list(o.terms)
        same = len({(t.feature, t.metric, t.norm) for t in terms}) == 1
        want = strategy or (choose_strategy(o.combine.kind, terms[0].metric.name, len(terms)) if same and optimise else PLAIN)
        if want == TABLES and not (same and (len(terms) == 1 or (o.combine.kind, terms[0].metric.name) in (("avg", "l1"), ("avg", "l2sq"), ("and", "linf")))):
            want = PLAIN
        chosen[o.name or f"object {len(chosen)}"] = want
        if want == TABLES:
            t = terms[0]
            low, high = joint_tables(grids[t.feature], terms, o.combine)
            parts.append(Lookup(t.feature, low, high, t.metric, t.norm, t.metric.name == "linf"))
        else:
            leaves = [Lookup(t.feature, *term_tables(grids[t.feature], t), t.metric, t.norm, t.metric.name == "linf") for t in terms]
            parts.append(leaves[0] if len(leaves) == 1 else Combine(o.combine, leaves))
    return (parts[0] if len(parts) == 1 else Combine(query.combine, parts)), chosen


def collapse_single_feature(query: ComplexQuery) -> ComplexQuery:
    """Several one-term objects of one feature as one object with several terms, so that tables apply to them."""
    terms = [t for o in query.objects for t in o.terms]
    if len(query.objects) == 1 or any(len(o.terms) != 1 for o in query.objects) or len({t.feature for t in terms}) != 1 or query.combine.kind not in ("avg", "and", "or"):
        return query
    from dataclasses import replace

    from cellbound.plans.model import RefObject

    return replace(query, objects=(RefObject(tuple(terms), query.combine, name=terms[0].feature),))


def plan(query: ComplexQuery, grids: dict[str, Grid], optimise: bool = True, strategy: str | None = None, order_only: bool = True):
    """((program, strategies), the query that it bounds): with ``order_only`` distances may be rescaled in an order-keeping way."""
    query = square_under_minmax(query) if optimise and order_only else query
    return compile_bounds(collapse_single_feature(query) if optimise or strategy else query, grids, optimise, strategy), query


__all__ = ["ABORT", "CAP", "PLAIN", "TABLES", "Combine", "Lookup", "Work", "compile_bounds", "joint_tables", "plan", "slice_gaps", "term_tables"]
