"""Arrow functions for what built-in expressions can also do: a cross-check and a user's surface (UF4-UF6)."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from cellbound.functions.metrics import Metric


def distance(metric: Metric, q: Sequence[float], w: Sequence[float] | None = None):
    """A vectorised distance to a point; equals ``metric.column``."""
    point, weights = np.array(q, np.float64), None if w is None else np.array(w, np.float64)

    @F.pandas_udf("double")
    def apply(vec: pd.Series) -> pd.Series:
        return pd.Series(metric.array(np.stack(vec.to_numpy()), point, weights)) if len(vec) else pd.Series([], dtype=float)

    return apply


def least_k(k: int):
    """An aggregate: the k least values of a group, ascending."""

    @F.pandas_udf("array<double>")
    def apply(x: pd.Series) -> list:
        values = np.sort(x.dropna().to_numpy(np.float64))
        return values[:k].tolist()

    return apply


class _ExplodeCells:
    def eval(self, codes: list):
        for dim, code in enumerate(codes or []):
            yield dim, int(code)


def register(spark: SparkSession) -> None:
    """``cb_explode_cells(codes)`` as a table function: one row (dim, code) for each dimension."""
    spark.udtf.register("cb_explode_cells", F.udtf(_ExplodeCells, returnType="dim int, code int"))
