"""The layout on disk: one wide table of codes and vectors sorted by id within hash buckets, and a catalogue."""

from __future__ import annotations

import json

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cellbound.functions.normalise import IDENTITY, Normaliser
from cellbound.operators.grid import Grid
from cellbound.operators.search import CellBoundIndex

CATALOGUE = "feature STRING, d INT, bits INT, n_objects LONG, lines STRING, cell_lo STRING, cell_hi STRING, mu DOUBLE, sigma DOUBLE"


def write_index(index: CellBoundIndex, path: str, buckets: int = 8) -> None:
    """Codes and vectors apart, both dealt by the same hash and sorted by id, so files pair up and ids skip row groups."""
    codes = [c for c in index.coded.columns if not c.startswith("v_")]
    vectors = [c for c in index.coded.columns if not c.startswith("c_")]
    rows = index.coded.repartition(buckets, "object_id").sortWithinPartitions("object_id").persist()
    try:
        rows.select(*codes).write.mode("overwrite").option("compression", "zstd").option("parquet.enable.dictionary", "false").parquet(f"{path}/codes")
        rows.select(*vectors).write.mode("overwrite").option("parquet.page.row.count.limit", "2048").option("parquet.bloom.filter.enabled#object_id", "true").parquet(f"{path}/vectors")
        n = rows.count()
    finally:
        rows.unpersist()
    dump = lambda a: json.dumps(np.asarray(a).tolist())
    spark = index.coded.sparkSession
    norm = lambda f: index.norms.get(f, IDENTITY)
    spark.createDataFrame([(f, g.dims, int(np.log2(g.slices)), n, dump(g.lines), dump(g.low), dump(g.high), float(norm(f).shift), float(norm(f).scale)) for f, g in index.grids.items()], CATALOGUE).coalesce(1).write.mode("overwrite").parquet(f"{path}/catalogue")


def catalogue(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(f"{path}/catalogue")


def read_index(spark: SparkSession, path: str, features: list[str] | None = None) -> "StoredIndex":
    """An index over stored files; only the columns of ``features`` are ever read."""
    rows = [r for r in catalogue(spark, path).collect() if features is None or r["feature"] in features]
    grids = {r["feature"]: Grid(*(np.array(json.loads(r[c])) for c in ("lines", "cell_lo", "cell_hi"))) for r in rows}
    codes = spark.read.parquet(f"{path}/codes")
    norms = {r["feature"]: Normaliser(r["mu"], r["sigma"]) for r in rows}
    return StoredIndex(codes, grids, {}, spark.read.parquet(f"{path}/vectors"), norms)


class StoredIndex(CellBoundIndex):
    """Phase 1 scans the code files, phase 2 reads rows of the vector files by id."""

    def __init__(self, coded, grids, measures, vectors, norms=None):
        super().__init__(coded, grids, measures, norms or {})
        self.vectors = vectors

    def point_rows(self):
        return self.vectors

    def inspect(self, query, candidates):
        return CellBoundIndex(self.vectors, self.grids).inspect(query, candidates)

    def exact(self, query, rows):
        if not any(c.startswith("v_") for c in rows.columns):
            rows = self.vectors.join(rows.select("object_id"), "object_id", "left_semi")
        return super().exact(query, rows)


def write_bucketed(df: DataFrame, table: str, buckets: int = 8) -> None:
    """A per-feature table bucketed and sorted by id: joins of two such tables need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, "object_id").sortBy("object_id").format("parquet").saveAsTable(table)


def storage_bytes(n: int, dims: list[int], bits: int, combos: list[list[int]]) -> dict[str, int]:
    """Bytes of codes for each feature once, and for each fused combination again (MF4)."""
    size = lambda d: -(-n * d * bits // 8)
    return {"per_feature": sum(map(size, dims)), "fused": sum(size(sum(c)) for c in combos)}


def usual_length(df: DataFrame, vec: str = "vec") -> int:
    """The length that most vectors have (the lesser one of a tie); 0 without vectors."""
    sizes = df.where(F.col(vec).isNotNull()).groupBy(F.size(vec).alias("d")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "d").first()
    return sizes["d"] if sizes else 0


def null_policy(df: DataFrame, dims: int, policy: str = "error", vec: str = "vec") -> DataFrame:
    """Rows whose vector is missing, of another length or not finite: an error, dropped, or kept out of reach."""
    bad = F.col(vec).isNull() | (F.size(vec) != dims) | F.exists(vec, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    bad = F.coalesce(bad, F.lit(True))
    if policy == "drop":
        return df.where(~bad)
    if policy == "worst":
        return df.withColumn(vec, F.when(bad, F.array_repeat(F.lit(1e300), dims)).otherwise(F.col(vec)))
    return df.withColumn(vec, F.when(bad, F.raise_error(F.lit("invalid vector")).cast("array<double>")).otherwise(F.col(vec)))
