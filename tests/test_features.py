"""Features are the same numbers in every job, as grids learnt in one job are used on rows of another."""

import duckdb
import pytest
from pyspark.sql import functions as F

from cellbound import workloads
from cellbound.operators.grid import learn_grid, value_counts, values_by_dim
from cellbound.sources.features import ORDER_SQL, extract, order_rows, sql
from cellbound.sources.tables import load


@pytest.mark.parametrize("name", ["ord9", "line4"])
def test_scaled_features_don_t_move_with_the_partitions(spark, sf, name):
    seen = set()
    before = spark.conf.get("spark.sql.shuffle.partitions"), spark.conf.get("spark.sql.files.maxPartitionBytes"), spark.conf.get("spark.sql.adaptive.enabled")
    try:
        spark.conf.set("spark.sql.adaptive.enabled", "false")
        for parts, size in (("1", "128m"), ("3", "16k"), ("7", "8k"), ("13", "4k")):
            spark.conf.set("spark.sql.shuffle.partitions", parts)
            spark.conf.set("spark.sql.files.maxPartitionBytes", size)
            seen.add(tuple(sorted((r["object_id"], tuple(r["vec"])) for r in extract(name, spark, sf).collect())))
    finally:
        for k, v in zip(("spark.sql.shuffle.partitions", "spark.sql.files.maxPartitionBytes", "spark.sql.adaptive.enabled"), before):
            spark.conf.set(k, v)
    assert len(seen) == 1


def test_grid_lines_are_values_of_the_rows_in_another_job(spark, sf):
    """``sweep_objects`` counts objects in the cells of a grid that an earlier job learnt: a value on a line must stay on it."""
    before = spark.conf.get("spark.sql.files.maxPartitionBytes"), spark.conf.get("spark.sql.adaptive.enabled")
    try:
        spark.conf.set("spark.sql.adaptive.enabled", "false")
        spark.conf.set("spark.sql.files.maxPartitionBytes", "8k")
        lines = learn_grid(extract("ord9", spark, sf), 4).lines
        for size in ("4k", "32k", "128m"):
            spark.conf.set("spark.sql.files.maxPartitionBytes", size)
            rows = [r["vec"] for r in extract("ord9", spark, sf).collect()]
            assert all(set(lines[j]) <= {v[j] for v in rows} for j in range(9))
    finally:
        spark.conf.set("spark.sql.files.maxPartitionBytes", before[0])
        spark.conf.set("spark.sql.adaptive.enabled", before[1])


@pytest.mark.parametrize("name, width", [("hash560", 560), ("hash128", 128), ("signs96", 96)])
def test_wide_features_need_no_shuffle_and_take_odd_texts(spark, tmp_path, name, width):
    """Words were exploded, hashed one by one and grouped twice, in every pass over the vectors."""
    texts = ["a b a", "", None, "ÄbK é~~", "-- 12", "word " * 3000]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(1).write.parquet(str(tmp_path / "documents.parquet"))
    df = extract(name, spark, str(tmp_path))
    assert "Exchange" not in df._jdf.queryExecution().executedPlan().toString()
    got = {r["object_id"]: r["vec"] for r in df.collect()}
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    want = dict(con.sql(sql(name)).fetchall())
    near = lambda a, b: a is b is None or abs(a - b) < 1e-12
    assert len(got) == len(texts) and all(len(got[i]) == width and all(map(near, got[i], want[i])) for i in want)


def test_values_are_counted_as_by_rows(spark):
    rows = spark.createDataFrame([(1, [0.0, 2.0]), (2, [-0.0, 3.0]), (3, [1.0, 2.0]), (4, None)], "object_id long, vec array<double>")
    key = lambda df: sorted(map(tuple, df.select("dim", "v", "rows").collect()))
    assert key(value_counts(rows)) == key(values_by_dim(rows).groupBy("dim", "v").count().withColumnRenamed("count", "rows"))


@pytest.fixture(scope="module")
def repeated_orders(spark, sf, tmp_path_factory):
    """Tables in which keys of orders come twice, with another price and day."""
    d = str(tmp_path_factory.mktemp("repeated"))
    orders = load(spark, sf, "orders")
    again = orders.where("o_orderkey % 3 = 0").withColumns({"o_totalprice": F.col("o_totalprice") + 1, "o_orderdate": F.expr("o_orderdate - INTERVAL 3 DAYS")})
    orders.unionByName(again).coalesce(1).write.parquet(f"{d}/orders.parquet")
    load(spark, sf, "lineitem").coalesce(1).write.parquet(f"{d}/lineitem.parquet")
    con = duckdb.connect()
    for t in ("orders", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{d}/{t}.parquet/*.parquet'")
    return d, con


def test_a_repeated_order_key_is_one_object_as_in_sql(spark, repeated_orders):
    d, con = repeated_orders
    found = order_rows(spark, d)
    assert sorted(map(tuple, found.collect())) == sorted(con.sql(f"SELECT {', '.join(found.columns)} FROM ({ORDER_SQL}) r").fetchall())


def test_sweep_objects_equals_its_sql_on_repeated_order_keys(spark, repeated_orders):
    d, con = repeated_orders
    want = con.sql(workloads.oracle_sql()["sweep_objects"])
    found = workloads.queries()["sweep_objects"](spark, d)
    assert found.columns == want.columns
    assert sorted(map(tuple, found.collect())) == sorted(want.fetchall())
