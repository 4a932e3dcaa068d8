"""Positions without one task for a group: equal to plain windows, whatever the pieces; plans without single-task windows."""

import numpy as np
import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

from cellbound.functions import metrics as M
from cellbound.operators import measures, order, ranked
from cellbound.operators.grid import grid_lines
from cellbound.plans.model import multi_object


@pytest.fixture(scope="module")
def rows(spark):
    rng = np.random.default_rng(7)
    values = [(i, int(rng.integers(0, 4)) if i % 3 else 0, float(rng.integers(0, 40)), int(rng.integers(1, 5))) for i in range(900)]
    return spark.createDataFrame(values, "object_id long, g int, x double, w long").repartition(5)


def collected(df, *columns):
    return sorted(tuple(r[c] for c in columns) for r in df.collect())


@pytest.mark.parametrize("most", [50, 10_000])
@pytest.mark.parametrize("by", [["g"], []])
def test_running_equals_windows(rows, by, most):
    w = Window.partitionBy(*by).orderBy("x", "object_id")
    want = rows.withColumns({"pos": F.row_number().over(w).cast("long"), "sum": F.sum("w").over(w.rowsBetween(Window.unboundedPreceding, 0))})
    got = order.running(order.running(rows, by, ["x", "object_id"], most=most), by, ["x", "object_id"], "w", "sum", most)
    assert collected(got, "object_id", "pos", "sum") == collected(want, "object_id", "pos", "sum") and set(got.columns) == set(want.columns)
    assert order.running(rows.where("false"), by, ["x"], most=most).count() == 0


@pytest.mark.parametrize("parts", [1, 7, 1000])
@pytest.mark.parametrize("small", [True, False])
def test_even_parts_equal_ntile(rows, monkeypatch, parts, small):
    monkeypatch.setattr(order, "MOST", 10_000 if small else 60)
    got = order.even_parts(rows, ["g"], ["x", "object_id"], parts, "part", 900)
    want = rows.withColumn("part", F.ntile(parts).over(Window.partitionBy("g").orderBy("x", "object_id")) - 1)
    assert collected(got, "object_id", "part") == collected(want, "object_id", "part")


def test_grid_lines_in_pieces(spark, monkeypatch):
    rng = np.random.default_rng(8)
    v = np.stack([rng.normal(size=700), rng.integers(0, 5, 700)], 1)
    df = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "object_id long, vec array<double>")
    whole = collected(grid_lines(df, 4), "dim", "s", "line")
    monkeypatch.setattr(order, "MOST", 40)
    assert collected(grid_lines(df, 4), "dim", "s", "line") == whole
    assert [x for d, s, x in whole if d == 0] == [np.sort(v[:, 0])[max(1, -(-s * 700 // 16)) - 1] for s in range(17)]


def test_sources_and_threshold_in_pieces(spark, monkeypatch):
    rng = np.random.default_rng(9)
    v = rng.normal(size=(400, 3)).round(1)
    coded = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "object_id long, v_a array<double>").repartition(4)
    q = multi_object("a", v[:2] + 0.03, M.L2SQ, k=6)
    one = lambda: [tuple(f(coded, q)[1].first()) for f in (ranked.a0, ranked.threshold)] + [collected(ranked.threshold(coded, q)[0], "object_id", "rnk")]
    whole = one()
    monkeypatch.setattr(order, "MOST", 64)
    assert one() == whole


def test_no_window_sorts_everything_in_one_task(spark, rows):
    bounds = rows.select("object_id", F.col("g").alias("n"), F.col("x").alias("lb"), (F.col("x") + 1).alias("ub"), (F.col("x") + 0.5).alias("distance"))
    for by in ((), ("n",)):
        text = measures.candidate_counts(bounds, 5, *by)._jdf.queryExecution().executedPlan().toString()
        assert ("TakeOrderedAndProject" in text or "WindowGroupLimit" in text) and "CartesianProduct" not in text
        if by:  # each task hands on k rows of a group
            assert text.count("WindowGroupLimit [n") >= 2 and "Partial" in text


def test_codes_round_trip_as_buffers():
    import pyarrow as pa

    from cellbound.operators.grid import binary, packed

    for kind in (np.uint8, np.uint16):
        c = np.random.default_rng(1).integers(0, 250, (17, 5)).astype(kind)
        column = binary(c)
        assert (packed(column, kind, 5) == c).all() and (packed(column.slice(3, 6), kind, 5) == c[3:9]).all()
        assert column.to_pylist() == [x.tobytes() for x in c] and packed(column.slice(0, 0), kind, 5).shape == (0, 5)
        assert packed(column.cast(pa.large_binary()), kind, 5).shape == (17, 5)
