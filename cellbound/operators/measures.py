"""Cost and quality measures."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cellbound.operators.bounds import Work, plan
from cellbound.operators.grid import Grid, matrix
from cellbound.plans.model import ComplexQuery


def bound_rows(features: DataFrame, cases: list[tuple[int, int, str, Grid, ComplexQuery]]) -> DataFrame:
    """(bits, n, object_id, lb, ub, distance) of every object in every case, from one pass over the vectors."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            v = matrix(batch.column(1))
            for bits, n, name, grid, query in cases:
                (program, _), _ = plan(query, {name: grid})
                codes = {name: grid.encode(v).astype(np.int64)}
                low, high = program.lower(codes, Work()), program.upper(codes, Work())
                size = len(v)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(size, bits), pa.int32()), pa.array(np.full(size, n), pa.int32()), batch.column(0), pa.array(low), pa.array(high), pa.array(query.arrays({name: v}))], ["bits", "n", "object_id", "lb", "ub", "distance"])

    return features.select("object_id", "vec").mapInArrow(run, "bits int, n int, object_id long, lb double, ub double, distance double")


def bound_error(rows: DataFrame, *by: str) -> DataFrame:
    """Mean and greatest gap on both sides (B1)."""
    g = rows.groupBy(*by) if by else rows
    r6 = lambda c, n: F.round(c, 6).alias(n)
    return g.agg(r6(F.avg(F.col("distance") - F.col("lb")), "mean_below"), r6(F.avg(F.col("ub") - F.col("distance")), "mean_above"), r6(F.max(F.col("distance") - F.col("lb")), "max_below"), r6(F.max(F.col("ub") - F.col("distance")), "max_above"))


def kth_smallest(rows: DataFrame, column: str, k: int, *by: str) -> DataFrame:
    """(by..., kth): the k-th smallest value (the greatest, of fewer); every task hands on k rows of a group at most."""
    if not by:
        return rows.select(column).orderBy(column).limit(k).agg(F.max(column).alias("kth"))
    place = F.row_number().over(Window.partitionBy(*by).orderBy(column))
    return rows.select(*by, column).withColumn("pos", place).where(F.col("pos") <= k).groupBy(*by).agg(F.max(column).alias("kth"))


def candidate_counts(rows: DataFrame, k: int, *by: str) -> DataFrame:
    """Objects inspected under the k-th upper bound, and the fewest that any order must inspect."""
    tau, kth = kth_smallest(rows, "ub", k, *by).withColumnRenamed("kth", "tau"), kth_smallest(rows, "distance", k, *by)
    limits = tau.join(kth, list(by)) if by else tau.crossJoin(kth)
    joined = rows.join(F.broadcast(limits), list(by)) if by else rows.crossJoin(F.broadcast(limits))  # a row for each case
    safe = lambda c: c + F.abs(c) * 1e-12 + 1e-12
    return joined.groupBy(*by).agg(F.count_if(F.col("lb") <= safe(F.col("tau"))).alias("candidates"), F.count_if(F.col("lb") <= safe(F.col("kth"))).alias("minimal"))


def io_model(n: int, dims: int, bits: int, inspected: int, width: int = 8) -> dict[str, int]:
    """Bytes of phase 1, of phase 2 and of a scan of exact vectors (K5)."""
    return {"codes": n * dims * bits // 8, "points": inspected * dims * width, "scan": n * dims * width}


def cpu_model(n: int, dims: int, bits: int, refs: int) -> dict[str, int]:
    """Per-dimension steps without and with bound tables (K6)."""
    return {"plain": n * dims * refs, "tables": n * dims + refs * dims * (1 << bits)}
