"""Edge lists in files, tables and databases."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

EDGE_DDL = "src long, dst long, weight double"
FORMATS = ("parquet", "csv", "json", "orc")


def write_edges(edges: DataFrame, path: str, fmt: str = "parquet") -> None:
    if fmt not in FORMATS:
        raise ValueError(f"format must be one of {FORMATS}")
    edges.select("src", "dst", "weight").write.format(fmt).save(path)


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", mode: str = "FAILFAST") -> DataFrame:
    """src, dst, weight; mode PERMISSIVE keeps unreadable CSV and JSON lines in _corrupt_record."""
    if fmt not in FORMATS:
        raise ValueError(f"format must be one of {FORMATS}")
    ddl = EDGE_DDL + (", _corrupt_record string" if mode == "PERMISSIVE" and fmt in ("csv", "json") else "")
    reader = spark.read.schema(ddl).format(fmt)
    return (reader.option("mode", mode) if fmt in ("csv", "json") else reader).load(path)


def write_text_edges(edges: DataFrame, path: str) -> None:
    """One 'src dst weight' line per edge."""
    edges.selectExpr("concat_ws(' ', src, dst, weight) AS value").write.text(path)


def read_text_edges(spark: SparkSession, path: str) -> DataFrame:
    parts = spark.read.text(path).selectExpr("split(trim(value), '[ \\t]+') AS p").where("size(p) >= 2")
    return parts.selectExpr("cast(p[0] AS long) AS src", "cast(p[1] AS long) AS dst", "coalesce(try_cast(get(p, 2) AS double), 1.0D) AS weight")


def jdbc_options(url: str, table: str, key: str, low: int, high: int, parts: int, fetch: int = 10_000) -> dict[str, str]:
    """Options of a partitioned read of a relation; each part is a range of the key."""
    if high < low or parts < 1:
        raise ValueError("the key range or the number of parts is wrong")
    return {"url": url, "dbtable": table, "partitionColumn": key, "lowerBound": str(low), "upperBound": str(high), "numPartitions": str(parts), "fetchsize": str(fetch)}


def read_relation(spark: SparkSession, options: dict[str, str]) -> DataFrame:
    return spark.read.format("jdbc").options(**options).load()


def write_bucketed(edges: DataFrame, table: str, buckets: int, key: str = "src") -> None:
    """A table whose joins on key need no shuffle."""
    edges.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(table)


class _Part(InputPartition):
    def __init__(self, first: int, last: int) -> None:
        self.first, self.last = first, last


class _GridReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.side, self.parts = int(options.get("side", 10)), int(options.get("parts", 4))

    def partitions(self) -> list[InputPartition]:
        cuts = [self.side * k // self.parts for k in range(self.parts + 1)]
        return [_Part(a, b) for a, b in zip(cuts, cuts[1:]) if a < b]

    def read(self, part: _Part) -> Iterator[pa.RecordBatch]:
        n, rows = self.side, []
        for r in range(part.first, part.last):
            for c in range(n):
                x = r * n + c
                rows += [(x, x + 1)] * (c + 1 < n) + [(x, x + n)] * (r + 1 < n)
        yield pa.RecordBatch.from_pydict({"src": pa.array([a for a, _ in rows], pa.int64()), "dst": pa.array([b for _, b in rows], pa.int64()), "weight": pa.array([1.0] * len(rows))})


class GridEdges(DataSource):
    """A generated grid graph, for tests and load: options side and parts; each part yields its own rows of the grid."""

    @classmethod
    def name(cls) -> str:
        return "walkcluster_grid"

    def schema(self) -> str:
        return EDGE_DDL

    def reader(self, schema) -> DataSourceReader:
        return _GridReader(self.options)
