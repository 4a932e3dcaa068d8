"""Connected components of an edge table, by alternating star contractions.

Each round joins every vertex with the least neighbour it has, first over greater then over lesser neighbours, until
only stars are left. Least neighbours are aggregated with map-side combine and joined back, so a hub never sits in
one task's memory; rounds grow with the logarithm of the longest path.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cellbound.llm.common import written


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(id, root): for each vertex of ``edges`` the least id that it is connected with.

    Loops, repeated edges and either direction are fine; null ends are dropped; no edges give no rows.
    """
    high, low = F.greatest(a, b), F.least(a, b)
    e = edges.where(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b))).select(high.alias("u"), low.alias("v")).distinct()
    e = written(e, "edges")
    seen = _mark(e)
    while True:
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        large = written(large, "large")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v"))
        e = written(small.where(F.col("u") != F.col("v")).distinct(), "edges")
        now = _mark(e)
        if now == seen:
            break
        seen = now
    roots = e.select("v").distinct().select(F.col("v").alias("id"), F.col("v").alias("root"))
    return e.select(F.col("u").alias("id"), F.col("v").alias("root")).unionByName(roots)


def _mark(e: DataFrame) -> tuple:
    """Count and an order-free checksum of the edges."""
    return tuple(e.agg(F.count("*"), F.sum(F.xxhash64("u", "v") % 1_000_003), F.bit_xor(F.xxhash64("u", "v"))).first())
