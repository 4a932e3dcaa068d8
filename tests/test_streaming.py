"""Objects that arrive in a stream are encoded by the fixed lines and found (ST5)."""

from pathlib import Path

from pyspark.sql import functions as F

from cellbound import workloads as W
from cellbound.functions import metrics as M
from cellbound.operators.grid import Grid, learn_grid
from cellbound.operators.search import CellBoundIndex, scan_knn
from cellbound.plans.model import multi_object
from cellbound.streaming import events as E


def features(df):
    """One vector for each event."""
    return df.select(F.col("event_id").alias("object_id"), F.array(F.col("value"), F.hour("ts").cast("double"), (F.col("user_id") % 10).cast("double")).alias("vec"))


def test_arriving_objects_are_encoded_and_found(spark, sf, tmp_path):
    W.ship(spark)
    rows = features(spark.read.schema(E.SCHEMA).parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp")))
    known = learn_grid(rows.where("object_id % 2 = 0"), 4)
    known.lines[:, 0], known.lines[:, -1] = known.lines[:, 0] - 1e6, known.lines[:, -1] + 1e6  # room for what arrives
    index = CellBoundIndex(rows.limit(0).select("object_id"), {"ev": Grid.of_lines(known.lines)})
    E.encode_arrivals(spark, sf, index, "ev", features, str(tmp_path / "codes"))
    stored = CellBoundIndex(spark.read.parquet(str(tmp_path / "codes")), index.grids)
    assert stored.coded.count() == rows.count()
    q = multi_object("ev", [rows.where("object_id = 3").first()["vec"]], M.L1, k=9)
    key = lambda df: sorted((r["object_id"], round(r["distance"], 9)) for r in df.collect())
    assert key(stored.knn(q)) == key(scan_knn(stored.coded, q))


def test_streams_end_in_files_not_on_the_driver(spark, sf):
    """The memory sink collects every row of a stream on the driver."""
    for rows in (E.sessions(spark, sf), E.follow_ups(spark, sf), E.counts(spark, sf)):
        files = rows.inputFiles()
        assert files and all("/stream-" in f for f in files)


def test_state_lies_in_files_and_the_session_keeps_its_settings(spark, sf):
    """Maps on the heap hold every key of a stream at once."""
    before = {k: spark.conf.get(k, None) for k in E.STATE}
    rows = E.sessions(spark, sf)
    assert {k: spark.conf.get(k, None) for k in E.STATE} == before
    path = Path(rows.inputFiles()[0].removeprefix("file:")).parents[1]
    state = [p.name for p in (path / "state" / "state").rglob("*.*")]
    assert any(n.endswith(".zip") for n in state) and not any(n.endswith(".delta") for n in state)


def test_an_empty_stream_gives_an_empty_result(spark, tmp_path):
    spark.createDataFrame([], E.SCHEMA).write.parquet(str(tmp_path / "events.parquet"))
    assert E.counts(spark, str(tmp_path)).count() == 0
    assert E.deduplicated(spark, str(tmp_path)).count() == 0
