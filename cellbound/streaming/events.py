"""Event streams: windows, late rows, duplicates, joins, arriving objects and standing queries (ST1-ST8).

Every function reads the file stream of ``events`` to its end (available-now trigger) and returns what the sink holds.
"""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cellbound.operators.search import CellBoundIndex, answer_set
from cellbound.plans.model import ComplexQuery

SCHEMA = "event_id LONG, ts TIMESTAMP_NTZ, user_id LONG, event_type STRING, value DOUBLE, props STRING"


def source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``ts`` becomes a timestamp, since event time cannot be without a zone."""
    raw = spark.readStream.schema(SCHEMA).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


_OWN: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; in a local session that names none, one of our own."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    if not (spark.sparkContext.master == "local" or spark.sparkContext.master.startswith("local[")):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return _OWN.setdefault(spark.sparkContext.applicationId, tempfile.mkdtemp(prefix="cellbound-"))


#: The state of keys lies in files of the executor's own folder, under a bound of memory, and not in maps on its heap.
STATE = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",
    "spark.sql.streaming.stateStore.rocksdb.maxMemoryUsageMB": "64",
}


@contextmanager
def state_in_files(spark: SparkSession) -> Iterator[None]:
    """Streams that start in here keep their state by ``STATE``; the session's own settings come back."""
    before = {k: spark.conf.get(k, None) for k in STATE}
    try:
        for k, v in STATE.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def drained(df: DataFrame, mode: str) -> DataFrame:
    """What the stream gave to its end: rows go to files of the shared folder, never through the driver.

    In complete mode the last batch is the whole result, in append mode all batches are.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    parts: list[str] = []

    def keep(batch: DataFrame, i: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{i}")
        parts.append(f"{path}/{i}")

    with state_in_files(spark):
        stream = df.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    stream.awaitTermination()
    parts = parts[-1:] if mode == "complete" else list(dict.fromkeys(parts))
    return spark.read.schema(df.schema).parquet(*parts) if parts else spark.createDataFrame([], df.schema)


def stamp(c: str) -> F.Column:
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss")


def counts(spark, d) -> DataFrame:
    return drained(source(spark, d).groupBy("event_type").agg(F.count("*").alias("n")), "complete")


def windowed(spark, d, size: str, slide: str | None = None) -> DataFrame:
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    out = drained(source(spark, d).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")), "complete")
    return out.select(stamp("w.start").alias("w_start"), "event_type", "n")


def sessions(spark, d, gap: str = "30 minutes") -> DataFrame:
    out = drained(source(spark, d).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")), "complete")
    return out.select("user_id", stamp("w.start").alias("w_start"), "n")


def closed_windows(spark, d, size: str = "1 hour", delay: str = "10 minutes") -> DataFrame:
    rows = source(spark, d).withWatermark("ts", delay).groupBy(F.window("ts", size).alias("w")).agg(F.count("*").alias("n"))
    return drained(rows, "append").select(stamp("w.start").alias("w_start"), "n")


def deduplicated(spark, d, delay: str = "1 hour") -> DataFrame:
    """Every event sent twice, and kept once."""
    twice = source(spark, d).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).drop("copy")
    out = drained(twice.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type"), "append")
    return out.groupBy("event_type").agg(F.count("*").alias("n"), F.countDistinct("event_id").alias("ids"))


def joined_static(spark, d, weights: DataFrame) -> DataFrame:
    rows = source(spark, d).join(F.broadcast(weights), "event_type").groupBy("user_id").agg(F.sum("weight").alias("weight"))
    return drained(rows, "complete")


def follow_ups(spark, d, within: str = "1 hour") -> DataFrame:
    """Purchases within an hour after a click of the same user (stream-stream join)."""
    click = source(spark, d).where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("u1"), F.col("ts").alias("t1")).withWatermark("t1", "1 hour")
    buy = source(spark, d).where("event_type = 'purchase'").select(F.col("event_id").alias("buy_id"), F.col("user_id").alias("u2"), F.col("ts").alias("t2")).withWatermark("t2", "1 hour")
    out = click.join(buy, F.expr(f"u1 = u2 AND t2 >= t1 AND t2 <= t1 + INTERVAL {within}"))
    return drained(out.select("u1", "click_id", "buy_id"), "append").select(F.col("u1").alias("user_id"), "click_id", "buy_id")


def standing(spark, d, extract: Callable[[DataFrame], DataFrame], query: ComplexQuery) -> DataFrame:
    """The k best objects so far, merged batch by batch: the state is the answer itself, and its k-th distance only falls."""
    feature = query.features[0]
    state: list = []

    def merge(batch: DataFrame, _: int) -> None:
        rows = extract(batch).select("object_id", F.col("vec").alias(f"v_{feature}"))
        found = CellBoundIndex(rows, {}).exact(query, rows)
        if state:
            found = found.unionByName(batch.sparkSession.createDataFrame(state, "object_id long, distance double"))
        state[:] = [(r["object_id"], r["distance"]) for r in answer_set(found, query.k).collect()]

    source(spark, d).writeStream.foreachBatch(merge).trigger(availableNow=True).start().awaitTermination()
    return answer_set(spark.createDataFrame(state, "object_id long, distance double"), query.k)


def encode_arrivals(spark, d, index: CellBoundIndex, feature: str, extract: Callable[[DataFrame], DataFrame], path: str) -> None:
    """Append arriving objects' codes and vectors to files, by the index's fixed lines (ST5)."""
    from cellbound.operators.grid import encode

    def write(batch: DataFrame, _: int) -> None:
        rows = extract(batch).select("object_id", F.col("vec").alias(f"v_{feature}"))
        encode(rows, index.grids[feature], f"v_{feature}", f"c_{feature}").write.mode("append").parquet(path)

    source(spark, d).writeStream.foreachBatch(write).trigger(availableNow=True).start().awaitTermination()
