"""Every query with SQL against DuckDB on the smallest tables."""

import glob
import os

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from walkcluster.catalog import QUERIES, SQL
from tests.conftest import SMALL

#: Slow ones run in the driver's check on larger tables.
SLOW = {"connection_summary", "answer_invariance", "cover_rounds_certificate", "multilevel_certificate", "threshold_partition_certificate", "w16_parallel_modes", "w02_compression_vs_bfs", "cocitation_cover_certificate", "seed_set_growth", "threshold_walk"}


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for p in glob.glob(f"{SMALL}/*.parquet"):
        c.sql(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return c


def plain(rows):
    def one(v):
        if isinstance(v, float):
            return None if v != v else round(v, 5) + 0.0
        return str(v) if hasattr(v, "isoformat") else float(v) if isinstance(v, (int,)) and not isinstance(v, bool) else v

    return sorted((tuple(one(v) for v in r) for r in rows), key=repr)


@pytest.mark.parametrize("name", sorted(set(SQL) - SLOW))
def test_against_sql(spark, duck, name):
    df = QUERIES[name](spark, SMALL)
    rel = duck.sql(SQL[name])
    assert sorted(df.columns) == sorted(rel.columns)
    cols = sorted(df.columns)
    got = [tuple(r[c] for c in cols) for r in df.collect()]
    want = [tuple(r[rel.columns.index(c)] for c in cols) for r in rel.fetchall()]
    assert plain(got) == plain(want)


def test_contract(spark):
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert entry.entry(spark).count() > 0


def test_registry_needs_no_session():
    import subprocess
    import sys

    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    done = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; assert len(e.queries()) > 100 and e.oracle_sql()"], cwd=root, capture_output=True, text=True)
    assert done.returncode == 0, done.stderr[-500:]


def test_threshold_study_starts_from_every_page(spark, monkeypatch):
    from walkcluster.plans import workloads

    monkeypatch.setattr(workloads, "threshold_study", lambda g, starts, *a: starts)
    assert QUERIES["w11_threshold_defects"](spark, SMALL).count() == spark.read.parquet(f"{SMALL}/pages.parquet").count()


def test_whole_tables_reach_the_result(spark, duck, tmp_path):
    """Rows past the id subsets of vector_cosine and outer_customers_suppliers."""
    vectors = spark.read.parquet(f"{SMALL}/embeddings.parquet").select("vec_id").distinct().collect()
    assert {r.vec_id for r in QUERIES["vector_centroid_cosine"](spark, SMALL).collect()} == {r.vec_id for r in vectors}
    spark.range(1, 401).select(F.col("id").alias("c_custkey")).write.parquet(f"{tmp_path}/customer.parquet")
    spark.range(1, 11).select(F.col("id").alias("s_suppkey")).write.parquet(f"{tmp_path}/supplier.parquet")
    got = QUERIES["outer_all_customers_suppliers"](spark, str(tmp_path)).collect()
    assert {r.cust for r in got} == set(range(1, 401)) and sum(r.supp > 0 for r in got) == 10
