"""SQL names for the scalar functions, and a k-NN table function (UF1, UF2)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

_SUM = "aggregate(zip_with(a, b, (x, y) -> {}), 0D, (s, x) -> s + x)"
SCALARS = {
    "cb_l1": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", _SUM.format("abs(x - y)")),
    "cb_l2": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", f"sqrt({_SUM.format('(x - y) * (x - y)')})"),
    "cb_l2sq": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", _SUM.format("(x - y) * (x - y)")),
    "cb_linf": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "array_max(zip_with(a, b, (x, y) -> abs(x - y)))"),
    "cb_and": ("x ARRAY<DOUBLE>", "DOUBLE", "array_max(x)"),
    "cb_or": ("x ARRAY<DOUBLE>", "DOUBLE", "array_min(x)"),
    "cb_avg": ("x ARRAY<DOUBLE>, w ARRAY<DOUBLE>", "DOUBLE", "aggregate(zip_with(x, w, (p, q) -> p * q), 0D, (s, p) -> s + p) / aggregate(w, 0D, (s, p) -> s + p)"),
    "cb_recommend_bits": ("b INT, d INT, d2 INT, multi BOOLEAN", "INT", "greatest(1, cast(ceil(b + 0.5D * log2(d2 / d) - 1e-9D) as int) + if(multi, 1, 0))"),
}


def register(spark: SparkSession) -> list[str]:
    """Create all scalar functions in the session; Catalyst inlines them."""
    for name, (args, kind, body) in SCALARS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
    return list(SCALARS)


def register_knn(spark: SparkSession, features: DataFrame, name: str, metric: str = "l2") -> None:
    """A table function ``cb_knn_<name>(point, k)`` over a view of (object_id, vec)."""
    register(spark)
    features.createOrReplaceTempView(f"cb_features_{name}")
    spark.sql(
        f"CREATE OR REPLACE TEMPORARY FUNCTION cb_knn_{name}(q ARRAY<DOUBLE>, k INT) RETURNS TABLE(object_id BIGINT, distance DOUBLE, rnk INT) RETURN "
        f"SELECT object_id, distance, rnk FROM (SELECT object_id, distance, rank() OVER (ORDER BY distance) AS rnk FROM (SELECT object_id, cb_{metric}(vec, cb_knn_{name}.q) AS distance FROM cb_features_{name})) WHERE rnk <= cb_knn_{name}.k"
    )
