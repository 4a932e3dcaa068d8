"""Positions and running sums in an order, without one task for a large group.

A group of more than ``MOST`` rows is cut at quantiles of its leading order column (mergeable sketches, a few numbers for
each group on the driver); sums of the pieces give offsets, and windows run within pieces. Results are exact, as pieces
only decide where the work is done. Rows that tie in the leading column share a piece.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Rows of a group that one task sorts, and pieces that a group is cut into at most.
MOST, PIECES = 500_000, 4096


def running(rows: DataFrame, by: list[str], order: list[str], weight: str | None = None, name: str = "pos", most: int | None = None, rows_at_most: int | None = None) -> DataFrame:
    """``rows`` with the running sum of ``weight`` (their position, without one) in each group, in ascending order.

    ``order`` begins with a numeric column. ``rows_at_most`` saves counting where the caller knows that groups are small.
    """
    most = MOST if most is None else most
    total = F.count("*") if weight is None else F.sum(weight)
    cuts = []
    if rows_at_most is None or rows_at_most > most:
        sizes = rows.groupBy(*by).agg(F.count("*").alias("_n")).where(F.col("_n") > most)
        large = [r.asDict() for r in sizes.collect()]  # at most one for every ``most`` rows
        if large:
            pieces = min(PIECES, max(2, -(-2 * max(r["_n"] for r in large) // most)))
            shares = F.array(*[F.lit(i / pieces) for i in range(1, pieces)])
            some = rows.join(F.broadcast(sizes.select(*by)), by, "left_semi") if by else rows
            cuts = some.groupBy(*by).agg(F.percentile_approx(order[0], shares, 20 * pieces).alias("_cuts")).collect()
    if not cuts:
        return rows.withColumn(name, _window(by, order, weight))
    spark = rows.sparkSession
    schema = ", ".join([*(f"`{c}` {rows.schema[c].dataType.simpleString()}" for c in by), f"_cuts array<{rows.schema[order[0]].dataType.simpleString()}>"])
    table = spark.createDataFrame([(*(r[c] for c in by), sorted(set(r["_cuts"]))) for r in cuts], schema)
    held = rows.join(F.broadcast(table), by, "left") if by else rows.crossJoin(F.broadcast(table))
    below = F.size(F.filter("_cuts", lambda c: c < F.col(order[0])))
    held = held.withColumn("_piece", F.when(F.col("_cuts").isNull(), 0).otherwise(below)).drop("_cuts")
    sums = held.join(F.broadcast(table.select(*by)), by, "left_semi") if by else held
    sums = sums.groupBy(*by, "_piece").agg(total.alias("_sum"))
    before = F.coalesce(F.sum("_sum").over(Window.partitionBy(*by).orderBy("_piece").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = F.broadcast(sums.withColumn("_before", before).select(*by, "_piece", "_before"))  # at most PIECES rows for each large group
    held = held.join(offsets, [*by, "_piece"], "left").withColumn(name, F.coalesce("_before", F.lit(0)) + _window([*by, "_piece"], order, weight))
    return held.drop("_piece", "_before")


def _window(by: list[str], order: list[str], weight: str | None) -> Column:
    w = Window.partitionBy(*by).orderBy(*order)
    return F.row_number().over(w).cast("long") if weight is None else F.sum(weight).over(w.rowsBetween(Window.unboundedPreceding, 0))


def even_parts(rows: DataFrame, by: list[str], order: list[str], parts: int, name: str, rows_at_most: int | None = None) -> DataFrame:
    """``rows`` with the number (from 0) of the part when each group is cut into ``parts`` that differ by a row at most."""
    if rows_at_most is not None and rows_at_most <= MOST:
        w = Window.partitionBy(*by)
        placed = rows.withColumns({"_size": F.count("*").over(w), "_pos": F.row_number().over(w.orderBy(*order)).cast("long")})
    else:
        sizes = rows.groupBy(*by).agg(F.count("*").alias("_size"))
        placed = running(rows, by, order, name="_pos", rows_at_most=rows_at_most)
        placed = placed.join(sizes, by) if by else placed.crossJoin(F.broadcast(sizes))
    small, larger = F.floor(F.col("_size") / parts), F.col("_size") % parts  # the first ``larger`` parts have one more
    head = larger * (small + 1)
    at = F.col("_pos") - 1
    part = F.when(at < head, F.floor(at / (small + 1))).otherwise(larger + F.floor((at - head) / F.greatest(small, F.lit(1))))
    return placed.withColumn(name, part.cast("long")).drop("_size", "_pos")
