"""Edges as they come: counts, windows, deduplication, running degrees, stale clusters."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from walkcluster.session import fresh_path, ship, written

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, per_trigger: int = 1) -> DataFrame:
    """A file stream of events; path is a folder or a pattern."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).parquet(path)


def drained(df: DataFrame, mode: str = "append", keys: list[str] | None = None, folder: str | None = None, told: Callable[[int], None] | None = None) -> DataFrame:
    """Run a stream over what is there and return its rows as a table.

    Each batch is written under its number, so a repeated batch replaces itself; with keys (update
    mode) the last row of each key counts. With a folder a run goes on where the last one with it
    ended or failed. told gets the number of each batch once its rows are written.
    """
    spark = df.sparkSession
    folder = folder or fresh_path(spark, "stream")
    out, check = f"{folder}/rows", f"{folder}/state"

    def save(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch_no", F.lit(number)).write.mode("overwrite").parquet(f"{out}/batch={number}")
        if told:
            told(number)

    q = df.writeStream.outputMode(mode).foreachBatch(save).option("checkpointLocation", check).trigger(availableNow=True).start()
    q.awaitTermination()
    rows = spark.read.schema(T.StructType([*df.schema.fields, T.StructField("batch_no", T.IntegerType())])).parquet(out)
    if not keys:
        return rows.select(*df.columns)
    rest = [c for c in df.columns if c not in keys]
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch_no").alias("r")).select(*keys, "r.*")


def event_counts(events: DataFrame) -> DataFrame:
    return events.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


def windowed(events: DataFrame, width: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Counts by tumbling or sliding windows; rows later than the watermark are dropped."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def new_edges(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """user-type edges, each once while the watermark keeps it in mind."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type")


def distinct_edges(events: DataFrame) -> DataFrame:
    """user-type edges, each once for good."""
    return events.select("user_id", "event_type").dropDuplicates(["user_id", "event_type"])


def running_degrees(edges: DataFrame) -> DataFrame:
    """Degrees of users, in update mode."""
    return edges.groupBy("user_id").agg(F.count(F.lit(1)).alias("deg"))


def with_clusters(edges: DataFrame, assignment: DataFrame) -> DataFrame:
    """Edges with the clusters of both ends (stream with table)."""
    a, b = assignment.select(F.col("id").alias("src"), F.col("cluster_id").alias("ca")), assignment.select(F.col("id").alias("dst"), F.col("cluster_id").alias("cb"))
    return edges.join(a, "src").join(b, "dst")


def views_then_purchases(events: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream with stream: a user's purchases within some time of a view."""
    v = events.where("event_type = 'view'").withWatermark("ts", within).select(F.col("user_id").alias("vu"), F.col("ts").alias("vt"), F.col("event_id").alias("view_id"))
    p = events.where("event_type = 'purchase'").withWatermark("ts", within).select("user_id", "ts", F.col("event_id").alias("purchase_id"))
    return v.join(p, F.expr(f"vu = user_id AND ts >= vt AND ts < vt + INTERVAL {within}")).select("view_id", "purchase_id")


class StaleClusters(StatefulProcessor):
    """Per cluster: cut and volume so far; a row when its conductance first drifts over the limit."""

    def __init__(self, limit: float) -> None:
        self.limit = limit

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("counts", "cut long, vol long, told boolean")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:
        cut, vol, told = self.state.get() if self.state.exists() else (0, 0, False)
        for df in rows:
            cut += int(df["crosses"].sum())
            vol += int((2 - df["crosses"].astype(int)).sum())
        stale = vol > 0 and cut / vol > self.limit
        if stale and not told:
            yield pd.DataFrame({"cluster_id": [key[0]], "cut": [cut], "vol": [vol]})
        self.state.update((cut, vol, bool(told or stale)))

    def close(self) -> None:
        pass


def stale_clusters(ends: DataFrame, limit: float) -> DataFrame:
    """cluster_id, cut, vol when a cluster drifts; ends has cluster_id and crosses for each end of an edge."""
    ship(ends.sparkSession)
    return ends.groupBy("cluster_id").transformWithStateInPandas(StaleClusters(limit), "cluster_id long, cut long, vol long", "Append", "none")


def split_files(events: DataFrame, path: str, parts: int = 4) -> str:
    """Events as several files in order of time, for streams in tests."""
    rows = written(events, "events")
    rows.withColumn("ts", F.col("ts").cast("timestamp")).repartitionByRange(parts, "ts").sortWithinPartitions("ts").write.parquet(path)
    return path
