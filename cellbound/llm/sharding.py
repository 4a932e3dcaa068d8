"""Sharding by sampled splitters (operator 9): shards of near equal bytes.

Every record has a 64-bit key, whose leading 40 bits name its text and the others its id, so equal texts lie side by side;
records of one key (repeated rows, or null ids with one text) are told apart by a row number. Records are drawn in
proportion to size, weighted quantiles of the draw cut the ordered (key, number) space into many fine ranges, exact sizes
of the ranges are counted, and overfull ranges are subdivided with a denser draw of their own, so that a text, or even
one row repeated, with a third of all rows is cut as well. Within its range, which one task sorts, a record's place in
the order of all bytes is known exactly; it decides the shard, so shards differ by no more than a record.

The narrow records (no texts) are written once, so every later pass sees the same row numbers.

Defined results: null text counts as empty (size 1, crc 0); null ids are keys like any other; repeated rows get slots of
their own; an empty table gives no rows; with fewer records than shards some shards stay empty.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cellbound.llm.common import ship, text_of, written

SHARDS = 16
#: Bounds: fine ranges, and expected sampled records for each; both stay on the driver.
LEAST_RANGES, MOST_RANGES, ROWS_PER_RANGE, SAMPLES = 1024, 8192, 50_000, 16
#: Counts of the ranges; a draw that leaves some range overfull is denser the next time.
ROUNDS = 12


def records(documents: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, size, text_crc32, key, row) of every document."""
    body, own = text_of(documents, text), F.col(f"`{doc_id}`")
    low = F.lit((1 << 24) - 1)
    key = F.xxhash64(body).bitwiseAND(F.bitwise_not(low)).bitwiseOR(F.xxhash64(F.lit("id"), own).bitwiseAND(low))
    return documents.select(own.alias("doc_id"), (F.octet_length(body) + 1).cast("long").alias("size"), F.crc32(body.cast("binary")).alias("text_crc32"), key.alias("key"), F.monotonically_increasing_id().alias("row"))


class Splitters:
    """Ascending (key, row) pairs; a record belongs to the range of the last pair that isn't beyond it."""

    def __init__(self, keys: np.ndarray, rows: np.ndarray):
        order = np.lexsort((rows, keys))
        keys, rows = keys[order], rows[order]
        new = np.ones(len(keys), bool)
        new[1:] = (keys[1:] != keys[:-1]) | (rows[1:] != rows[:-1])
        self.keys, self.rows = keys[new], rows[new]

    def range_of(self, keys: np.ndarray, rows: np.ndarray) -> np.ndarray:
        low, high = np.searchsorted(self.keys, keys, "left"), np.searchsorted(self.keys, keys, "right")
        out = low.copy()
        on = np.flatnonzero(low < high)  # records whose key is a splitter's
        for a in np.unique(low[on]):
            mine = on[low[on] == a]
            out[mine] = a + np.searchsorted(self.rows[a : high[mine[0]]], rows[mine], "right")
        return out

    def column(self):
        @F.pandas_udf("int")
        def number(key: pd.Series, row: pd.Series) -> pd.Series:
            return pd.Series(self.range_of(key.to_numpy(np.int64), row.to_numpy(np.int64)).astype(np.int32))

        return number("key", "row")


def quantiles(keys: np.ndarray, rows: np.ndarray, weights: np.ndarray, parts: int) -> tuple[np.ndarray, np.ndarray]:
    """At most parts - 1 (key, row) pairs that cut the weighted draw evenly."""
    if not len(keys) or parts < 2:
        return keys[:0], rows[:0]
    order = np.lexsort((rows, keys))
    total = np.cumsum(weights[order])
    at = np.unique(np.minimum(np.searchsorted(total, total[-1] * np.arange(1, parts) / parts), len(keys) - 1))
    return keys[order][at], rows[order][at]


def draw(rows: DataFrame, rate: float, salt: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(key, row, weight) of records drawn one by one with probability min(1, size * rate), and what each stands for."""
    spot = F.pmod(F.xxhash64(F.lit(salt), "key", "row"), F.lit(1 << 30)) / F.lit(float(1 << 30))
    got = rows.where(spot < F.col("size") * F.lit(rate)).select("key", "row", F.greatest(F.lit(1.0), F.col("size") * F.lit(rate)).alias("w")).toPandas()
    return got["key"].to_numpy(np.int64), got["row"].to_numpy(np.int64), got["w"].to_numpy(np.float64)


def splitters_of(rows: DataFrame, n: int, total: int, ranges: int) -> tuple[Splitters, pd.DataFrame]:
    """Splitters under which no range of several records holds more than a few ranges' share, and the size of each range."""
    cuts = Splitters(*quantiles(*draw(rows, ranges * SAMPLES / total), ranges))
    for k in range(ROUNDS):
        held = rows.withColumn("range", cuts.column())
        stat = held.groupBy("range").agg(F.sum("size").alias("bytes"), F.count("*").alias("rows")).orderBy("range").toPandas()
        over = stat[((stat["bytes"] > 2 * total / ranges) | (stat["rows"] > 4 * n / ranges + 8)) & (stat["rows"] > 1)]
        if over.empty or k == ROUNDS - 1:
            break
        # each of them gets about SAMPLES records for every part, whether it is its bytes or its rows that are too many
        parts = np.ceil(np.maximum(over["bytes"] / total, over["rows"] / n) * ranges) + 1
        rate = F.element_at(F.create_map(*[F.lit(x) for r, p, b in zip(over["range"], parts, over["bytes"]) for x in (int(r), float(p * SAMPLES * (k + 1) / b))]), F.col("range"))
        some = held.where(F.col("range").isin([int(x) for x in over["range"]])).withColumn("size", F.col("size") * rate)
        keys, numbers, weights = draw(some, 1.0, k + 1)
        own = cuts.range_of(keys, numbers)
        more = [(cuts.keys, cuts.rows)]
        for r, p in zip(over["range"], parts):
            mine = own == r
            more.append(quantiles(keys[mine], numbers[mine], weights[mine], int(p)))
        cuts = Splitters(np.concatenate([x for x, _ in more]), np.concatenate([x for _, x in more]))
    return cuts, stat


def shard_by_bytes(documents: DataFrame, shards: int = SHARDS, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard for every row."""
    spark = documents.sparkSession
    ship(spark)
    rows = written(records(documents, doc_id, text), "records")
    n, total = rows.agg(F.count("*"), F.coalesce(F.sum("size"), F.lit(0))).first()
    if not n:
        return _result(rows.withColumn("shard", F.lit(0)).withColumn("slot", F.lit(0).cast("long")))
    cuts, stat = splitters_of(rows, n, total, int(min(MOST_RANGES, max(LEAST_RANGES, n // ROWS_PER_RANGE))))
    start = stat["bytes"].cumsum() - stat["bytes"]
    begins = spark.createDataFrame([(int(r), int(b)) for r, b in zip(stat["range"], start)], "range int, begin long")
    order = Window.partitionBy("range").orderBy("key", "row")
    held = rows.withColumn("range", cuts.column()).join(F.broadcast(begins), "range")  # a row for each range
    middle = F.col("begin") + F.sum("size").over(order.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size") / 2
    held = held.withColumns({"place": F.row_number().over(order), "shard": F.least(F.floor(middle * shards / F.lit(total)), F.lit(shards - 1)).cast("int")})
    held = written(held.select("doc_id", "size", "text_crc32", "range", "shard", "place"), "places")
    # rows of earlier ranges in the shard, and of the range in earlier shards
    parts = held.groupBy("range", "shard").agg(F.count("*").alias("rows"), F.min("place").alias("first")).orderBy("range", "shard").toPandas()
    parts["before"] = parts.groupby("shard")["rows"].cumsum() - parts["rows"]
    before = spark.createDataFrame([(int(r.range), int(r.shard), int(r.before - r.first)) for r in parts.itertuples()], "range int, shard int, before long")  # one or two for each range
    return _result(held.join(F.broadcast(before), ["range", "shard"]).withColumn("slot", (F.col("before") + F.col("place")).cast("long")))


def _result(rows: DataFrame) -> DataFrame:
    return rows.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), F.col("shard").cast("int").alias("shard"), "slot", F.lit(None).cast("int").alias("grown_shard"))
