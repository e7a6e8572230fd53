"""Streams against their batch answers."""

import datetime as dt

import pytest
from pyspark.errors import StreamingQueryException
from pyspark.sql import functions as F

from walkcluster.streaming import edges as st


def _files(spark, tmp_path, groups):
    for k, rows in enumerate(groups):
        df = spark.createDataFrame([(i, dt.datetime(2024, 1, 1) + dt.timedelta(hours=h), u, t, 1.0, "{}") for i, h, u, t in rows], st.EVENTS)
        df.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    return str(tmp_path / "in")


def test_late_rows_are_dropped(spark, tmp_path):
    path = _files(spark, tmp_path, [[(1, 0, 1, "view")], [(2, 50, 1, "view")], [(3, 90, 1, "view")]])
    late = spark.createDataFrame([(9, dt.datetime(2024, 1, 1), 1, "view", 1.0, "{}")], st.EVENTS)
    late.coalesce(1).write.mode("append").parquet(path)
    rows = st.drained(st.windowed(st.event_stream(spark, path), "1 hour", late="2 hours")).collect()
    assert all(r.n == 1 for r in rows)


def test_repeated_edges_count_once(spark, tmp_path):
    path = _files(spark, tmp_path, [[(1, 0, 1, "view"), (2, 1, 1, "view")], [(3, 2, 1, "view"), (4, 2, 2, "view")]])
    assert sorted(r.user_id for r in st.drained(st.distinct_edges(st.event_stream(spark, path))).collect()) == [1, 2]
    assert len(st.drained(st.new_edges(st.event_stream(spark, path), "1 day")).collect()) == 2


def test_running_degrees_end_at_the_batch_answer(spark, tmp_path):
    path = _files(spark, tmp_path, [[(1, 0, 1, "a"), (2, 0, 2, "a")], [(3, 1, 1, "b")]])
    got = st.drained(st.running_degrees(st.event_stream(spark, path)), "update", ["user_id"])
    assert {r.user_id: r.deg for r in got.collect()} == {1: 2, 2: 1}


def test_a_failed_batch_counts_once_after_restart(spark, tmp_path):
    path = _files(spark, tmp_path, [[(1, 0, 1, "a"), (2, 0, 2, "a")], [(3, 1, 1, "b"), (4, 1, 1, "a")], [(5, 2, 3, "b")]])
    seen = []

    def fail_once(number):
        seen.append(number)
        if seen == [0, 1]:  # the rows of batch 1 are written, its commit is not
            raise RuntimeError("lost")

    for query, mode, keys in ((st.distinct_edges, "append", None), (st.event_counts, "update", ["event_type"])):
        seen.clear()
        folder = str(tmp_path / query.__name__)
        run = lambda: st.drained(query(st.event_stream(spark, path)), mode, keys, folder, fail_once)  # noqa: B023, E731
        with pytest.raises(StreamingQueryException):
            run()
        got = sorted(tuple(r) for r in run().collect())
        assert seen == [0, 1, 1, 2]
        assert got == sorted(tuple(r) for r in query(spark.read.schema(st.EVENTS).parquet(path)).collect())


def test_views_and_purchases_meet(spark, tmp_path):
    path = _files(spark, tmp_path, [[(1, 0, 1, "view"), (2, 0, 2, "view")], [(3, 0, 1, "purchase"), (4, 5, 2, "purchase")]])
    rows = st.drained(st.views_then_purchases(st.event_stream(spark, path), "1 hour")).collect()
    assert [(r.view_id, r.purchase_id) for r in rows] == [(1, 3)]


def test_edges_get_clusters(spark):
    e = spark.createDataFrame([(1, 2)], "src long, dst long")
    c = spark.createDataFrame([(1, 1), (2, 9)], "id long, cluster_id long")
    r = st.with_clusters(e, c).withColumn("crosses", F.col("ca") != F.col("cb")).first()
    assert r.crosses


def test_drifting_clusters_are_told_once(spark, tmp_path):
    key = "spark.sql.streaming.stateStore.providerClass"
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        for rows in ([(1, False), (1, False), (2, True)], [(1, True)] * 3, [(1, True), (2, True)]):
            spark.createDataFrame(rows, "cluster_id long, crosses boolean").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        ends = spark.readStream.schema("cluster_id long, crosses boolean").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
        rows = st.drained(st.stale_clusters(ends, 0.4)).collect()
        assert sorted(r.cluster_id for r in rows) == [1, 2]
    finally:
        spark.conf.unset(key)
