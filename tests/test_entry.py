import subprocess
import sys

import duckdb
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = ["knn_single_l2", "multi_tables_avg_l2sq", "complex_full", "a0_costs", "bound_error_by_bits", "stream_tumbling", "feedback_reweight", "knn_ties_all"]


def test_flagship(spark):
    assert entry.entry(spark).count() >= 15


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = entry.queries()[name](spark, sf)
    cols = sorted(df.columns)
    want = con.sql(entry.oracle_sql()[name])
    assert cols == sorted(want.columns)
    flat = lambda rows: sorted(tuple(f"{x:.6f}" if isinstance(x, float) else str(x) for x in r) for r in rows)
    order = [want.columns.index(c) for c in cols]
    assert flat(tuple(r[c] for c in cols) for r in df.collect()) == flat(tuple(r[i] for i in order) for r in want.fetchall())


@pytest.mark.parametrize("name, table", [("recommended_bits", "embeddings"), ("strategy_matrix", "events")])
def test_query_reads_a_given_table(spark, sf, name, table):
    assert any(f.endswith(f"/{table}.parquet") for f in entry.queries()[name](spark, sf).inputFiles())
    test_query_equals_sql(spark, sf, name)


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_library_does_not_need_the_optional_folder():
    code = "import sys, cellbound.workloads as w; assert not any(m.startswith('cellbound.llm') for m in sys.modules); print(len(w.queries()))"
    assert int(subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, check=True, cwd=entry.__file__.rpartition("/")[0]).stdout.split()[-1]) > 100


def test_batch_takes_every_fiftieth_row(spark, sf):
    ids = spark.read.parquet(f"{sf}/embeddings.parquet").where("vec_id % 50 = 0").count()
    assert entry.queries()["complex_batch_all"](spark, sf).select("query_id").distinct().count() == ids
