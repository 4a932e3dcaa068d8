"""Equi-population grids, cell codes and tight cells."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cellbound.operators.order import running


@dataclass
class Grid:
    """Lines of each dimension (d x (S + 1)) and the interval that each cell really uses (d x S)."""

    lines: np.ndarray
    low: np.ndarray
    high: np.ndarray

    @property
    def slices(self) -> int:
        return self.low.shape[1]

    @property
    def dims(self) -> int:
        return self.low.shape[0]

    @property
    def code_type(self):
        return np.uint8 if self.slices <= 256 else np.uint16

    @staticmethod
    def of_lines(lines: np.ndarray) -> "Grid":
        return Grid(lines, lines[:, :-1].copy(), lines[:, 1:].copy())

    def encode(self, v: np.ndarray) -> np.ndarray:
        """Interior lines strictly below each value."""
        out = np.empty(v.shape, self.code_type)
        for j in range(self.dims):
            out[:, j] = np.searchsorted(self.lines[j, 1:-1], v[:, j], "left")
        return out

    def coarsen(self, fewer: int) -> "Grid":
        """The grid of ``fewer`` bits less: its lines are a subset, its cells unions."""
        step = 1 << fewer
        return Grid(self.lines[:, ::step], self.low[:, ::step], self.high[:, step - 1 :: step])

    def widen(self, v: np.ndarray) -> "Grid":
        """Outer lines and the cells hit, widened so that new values lie inside; codes keep their meaning."""
        lines, low, high = self.lines.copy(), self.low.copy(), self.high.copy()
        lines[:, 0], lines[:, -1] = np.minimum(lines[:, 0], v.min(0)), np.maximum(lines[:, -1], v.max(0))
        codes = self.encode(v)
        for j in range(self.dims):
            np.minimum.at(low[j], codes[:, j], v[:, j])
            np.maximum.at(high[j], codes[:, j], v[:, j])
        return Grid(lines, low, high)


def values_by_dim(features: DataFrame) -> DataFrame:
    return features.select("object_id", F.posexplode("vec").alias("dim", "v"))


def value_counts(features: DataFrame) -> DataFrame:
    """(dim, v, rows): how often each value is in its dimension; batches count their own first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            v = matrix(batch.column(0))
            found = [np.unique(v[:, j], return_counts=True) for j in range(v.shape[1])]
            if found:
                dim = np.repeat(np.arange(len(found), dtype=np.int32), [len(x) for x, _ in found])
                yield pa.RecordBatch.from_arrays([pa.array(dim), pa.array(np.concatenate([x for x, _ in found])), pa.array(np.concatenate([n for _, n in found]), pa.int64())], ["dim", "v", "rows"])

    each = features.select("vec").where("vec IS NOT NULL").mapInArrow(run, "dim int, v double, rows long")
    return each.groupBy("dim", "v").agg(F.sum("rows").alias("rows"))


def grid_lines(features: DataFrame, bits: int, counts: DataFrame | None = None) -> DataFrame:
    """(dim, s, line): exact lines; line s is the value at position ceil(s N / S) of the dimension, line 0 the least.

    Equal values are counted first (or given as ``counts``), and the values of a dimension are ordered in pieces.
    """
    slices = 1 << bits
    counts = values_by_dim(features).groupBy("dim", "v").agg(F.count("*").alias("rows")) if counts is None else counts
    total = counts.groupBy("dim").agg(F.sum("rows").alias("n"))
    ranked = running(counts, ["dim"], ["v"], "rows", "to").join(F.broadcast(total), "dim")  # a row for each dimension
    # the lines at positions from..to of the dimension: ceil(s n / S) in that range
    before = F.col("to") - F.col("rows")
    first = F.when(before == 0, 0).otherwise(F.floor(before * slices / F.col("n")) + 1).cast("long")
    last = F.floor(F.col("to") * slices / F.col("n")).cast("long")
    held = ranked.withColumns({"at": first, "last": last}).where(F.col("at") <= F.col("last"))
    return held.select("dim", F.explode(F.sequence("at", "last")).alias("s"), F.col("v").alias("line"))


def grid_lines_approx(features: DataFrame, bits: int, accuracy: int = 10_000) -> DataFrame:
    """The same from mergeable quantile sketches, with exact least and greatest values: one pass, no sort (scale mode)."""
    slices = 1 << bits
    shares = [s / slices for s in range(1, slices)]
    stat = values_by_dim(features).groupBy("dim").agg(F.min("v").alias("lo"), F.percentile_approx("v", shares, accuracy).alias("mid"), F.max("v").alias("hi"))
    lines = F.concat(F.array("lo"), F.col("mid"), F.array("hi"))
    return stat.select("dim", F.posexplode(lines).alias("s", "line")).select("dim", F.col("s").cast("long").alias("s"), "line")


def learn_grid(features: DataFrame, bits: int = 8, mode: str = "exact") -> Grid:
    """Grid on the driver: d x (2^bits + 1) numbers, whatever the number of objects."""
    if mode == "exact":
        counts = value_counts(features).persist()  # read for sizes, totals and positions, and much less than the vectors
        try:
            found = grid_lines(features, bits, counts).toPandas()
        finally:
            counts.unpersist()
    else:
        found = grid_lines_approx(features, bits).toPandas()
    found = found.sort_values(["dim", "s"])
    if found.empty:
        return Grid.of_lines(np.zeros((0, (1 << bits) + 1)))
    lines = found["line"].to_numpy(np.float64).reshape(-1, (1 << bits) + 1)
    return Grid.of_lines(np.maximum.accumulate(lines, 1))


def matrix(column: pa.Array) -> np.ndarray:
    """A list column of equal lengths as a matrix."""
    if not len(column):
        return np.zeros((0, 0))
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return np.asarray(flat, np.float64).reshape(len(column), -1)


def packed(column: pa.Array, kind, d: int) -> np.ndarray:
    """A binary column of codes as a matrix, without making an object for each row; no value may be null."""
    if column.null_count:
        raise ValueError("codes are missing")
    if column.type != pa.binary():
        column = column.cast(pa.binary())
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int32)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int32)
    held = np.frombuffer(data, np.uint8)[at[0] : at[-1]] if data is not None else np.zeros(0, np.uint8)
    return held.view(kind).reshape(len(column), d)


def binary(codes: np.ndarray) -> pa.Array:
    """Rows of a matrix of codes as a binary column."""
    width = codes.shape[1] * codes.itemsize
    offsets = np.arange(len(codes) + 1, dtype=np.int32) * width
    return pa.Array.from_buffers(pa.binary(), len(codes), [None, pa.py_buffer(offsets.tobytes()), pa.py_buffer(np.ascontiguousarray(codes).tobytes())])


def encode(features: DataFrame, grid: Grid, vec: str = "vec", codes: str = "codes") -> DataFrame:
    """``features`` with the packed codes of ``vec`` (one or two bytes a dimension), by Arrow batches (V2)."""
    names = [f.name for f in features.schema.fields]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            c = grid.encode(matrix(batch.column(names.index(vec)))) if batch.num_rows else np.zeros((0, 1), grid.code_type)
            yield pa.RecordBatch.from_arrays([*batch.columns, binary(c)], [*names, codes])

    return features.mapInArrow(run, T.StructType([*features.schema.fields, T.StructField(codes, T.BinaryType())]))


def encode_native(features: DataFrame, lines: DataFrame, bits: int) -> DataFrame:
    """(object_id, codes) as an array, with built-in functions only; ``lines`` is the table of grid lines."""
    inner = lines.where((F.col("s") > 0) & (F.col("s") < (1 << bits))).groupBy("dim").agg(F.collect_list("line").alias("l"))
    all_lines = inner.agg(F.transform(F.array_sort(F.collect_list(F.struct("dim", "l"))), lambda x: x["l"]).alias("grid"))
    codes = F.zip_with("vec", "grid", lambda v, l: F.size(F.filter(l, lambda x: x < v)))
    return features.join(F.broadcast(all_lines)).select("object_id", codes.alias("codes"))


def encode_by_range_join(features: DataFrame, lines: DataFrame, bits: int) -> DataFrame:
    """(object_id, dim, code) by joining values with half-open slices."""
    w = Window.partitionBy("dim").orderBy("s")
    slices = lines.withColumn("hi", F.lead("line").over(w)).where(F.col("hi").isNotNull() | (F.col("s") == (1 << bits) - 1)).select("dim", F.col("s").cast("int").alias("code"), F.when(F.col("s") == 0, F.lit(float("-inf"))).otherwise(F.col("line")).alias("lo"), F.when(F.col("s") == (1 << bits) - 1, F.lit(float("inf"))).otherwise(F.col("hi")).alias("hi"))
    return values_by_dim(features).join(F.broadcast(slices), "dim").where((F.col("v") > F.col("lo")) & (F.col("v") <= F.col("hi"))).select("object_id", "dim", "code")


def cell_extent(coded: DataFrame) -> DataFrame:
    """(dim, code, lo, hi, n) of the cells in use, from (object_id, vec, codes array) rows."""
    rows = coded.select(F.posexplode(F.arrays_zip(F.col("vec").alias("v"), F.col("codes").alias("c"))).alias("dim", "x"))
    return rows.groupBy("dim", F.col("x.c").alias("code")).agg(F.min("x.v").alias("lo"), F.max("x.v").alias("hi"), F.count("*").alias("n"))


def tighten(features: DataFrame, grid: Grid, vec: str = "vec") -> Grid:
    """The grid with each cell's interval shrunk to the values it holds; at most d x S rows come to the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        low, high = np.full(grid.low.shape, np.inf), np.full(grid.low.shape, -np.inf)
        for batch in batches:
            if batch.num_rows:
                v = matrix(batch.column(0))
                c = grid.encode(v)
                for j in range(grid.dims):
                    np.minimum.at(low[j], c[:, j], v[:, j])
                    np.maximum.at(high[j], c[:, j], v[:, j])
        dim, code = np.nonzero(low <= high)
        yield pa.RecordBatch.from_arrays([pa.array(dim), pa.array(code), pa.array(low[dim, code]), pa.array(high[dim, code])], ["dim", "code", "lo", "hi"])

    found = features.select(vec).mapInArrow(run, "dim long, code long, lo double, hi double").groupBy("dim", "code").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).toPandas()
    low, high = grid.low.copy(), grid.high.copy()
    at = found["dim"].to_numpy(np.int64), found["code"].to_numpy(np.int64)
    low[at], high[at] = found["lo"].to_numpy(), found["hi"].to_numpy()
    return Grid(grid.lines, low, high)
