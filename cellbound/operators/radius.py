"""Pairs of a table within a radius under L2, exact, in blocks of bounded size."""

from __future__ import annotations

from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cellbound.operators.grid import matrix

#: Dimensions that cells are cut by, rows of a block (about), and distances held at a time.
CUT, BLOCK, HELD = 3, 4096, 1 << 20


def compare(ids: np.ndarray, v: np.ndarray, first: np.ndarray, second: np.ndarray | None, radius: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Pairs of rows ``first`` with rows ``second`` (or each other) within the radius, each with its lesser id first.

    Products rule pairs out with room for rounding; what is left is compared by differences.
    """
    inside = second is None
    second = first if inside else second
    out, step = [], max(1, HELD // max(1, len(second)))
    b = v[second]
    size = (b * b).sum(1)
    for at in range(0, len(first), step):
        rows = first[at : at + step]
        a = v[rows]
        own = (a * a).sum(1)
        near = own[:, None] + size - 2 * (a @ b.T)
        i, j = np.nonzero(near <= radius * radius + 1e-12 * (1 + own[:, None] + size) * v.shape[1])
        if inside:
            i, j = i[later := j > at + i], j[later]
        i, j = rows[i], second[j]
        total = np.zeros(len(i))
        for k in range(v.shape[1]):
            gap = np.abs(v[i, k] - v[j, k])
            total += gap * gap
        x = np.sqrt(total)
        keep = x <= radius
        out.append((ids[i[keep]], ids[j[keep]], x[keep]))
    i, j, x = (np.concatenate([o[c] for o in out]) if out else np.zeros(0) for c in range(3))
    return np.minimum(i, j), np.maximum(i, j), x


def radius_join(rows: DataFrame, radius: float, block: int = BLOCK) -> DataFrame:
    """(a, b, distance): every pair a < b of (object_id, vec) rows within the radius.

    Cells are as wide as the radius in the first dimensions, so a pair lies in the same or neighbouring cells; large cells are
    dealt into blocks by hash, and a task compares two blocks. Vectors that are null or not finite are near nothing.
    """
    finite = rows.where(F.forall("vec", lambda x: F.abs(x) < float("inf")))
    cell = F.transform(F.slice("vec", 1, CUT), lambda x: F.floor(x / radius))
    celled = finite.select("object_id", "vec", cell.alias("cell"))
    sizes = celled.groupBy("cell").agg(F.ceil(F.count("*") / block).alias("parts"))
    part = F.pmod(F.xxhash64("object_id"), F.col("parts"))
    placed = celled.join(sizes, "cell").select("object_id", "vec", F.struct("cell", part.alias("part")).alias("block"))

    steps = F.array(*[F.array(*map(F.lit, s)) for s in product((-1, 0, 1), repeat=CUT)])
    near = F.array_distinct(F.transform(steps, lambda s: F.transform("cell", lambda x, i: x + F.element_at(s, i + 1))))
    blocks = sizes.select("cell", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("parts") - 1)).alias("part"))
    left = blocks.select(F.struct("cell", "part").alias("one"), F.explode(near).alias("cell"))
    pairs = left.join(blocks, "cell").select("one", F.struct("cell", "part").alias("other")).where(F.col("one") <= F.col("other"))
    sides = F.when(F.col("one") == F.col("other"), F.array(F.lit(0))).otherwise(F.array(F.lit(0), F.lit(1)))
    wanted = pairs.select("one", "other", F.explode(sides).alias("side")).withColumn("block", F.when(F.col("side") == 0, F.col("one")).otherwise(F.col("other")))

    def run(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        ids, side = table.column("object_id").to_numpy(), table.column("side").to_numpy()
        v = matrix(table.column("vec").chunk(0))
        first, second = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
        a, b, x = compare(ids, v, first, None if table.column("one")[0] == table.column("other")[0] else second, radius)
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64()), "distance": pa.array(x, pa.float64())}).filter(pa.array(a < b))

    dealt = placed.join(wanted, "block").select("one", "other", "object_id", "vec", "side")
    return dealt.groupBy("one", "other").applyInArrow(run, "a long, b long, distance double")
