"""Graphs, clusterings and their schemas."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

NODES = T.StructType([T.StructField("id", T.LongType(), False), T.StructField("kind", T.StringType()), T.StructField("label", T.StringType())])
EDGES = T.StructType([T.StructField("src", T.LongType(), False), T.StructField("dst", T.LongType(), False), T.StructField("weight", T.DoubleType()), T.StructField("kind", T.StringType())])
ASSIGNMENT = T.StructType([T.StructField("id", T.LongType(), False), T.StructField("cluster_id", T.LongType(), False)])
STATE = T.StructType([T.StructField("walk_id", T.LongType(), False), T.StructField("id", T.LongType(), False), T.StructField("mass", T.LongType(), False)])

#: id = kind number * KIND_STEP + key
KIND_STEP = 10**12
KINDS = {"region": 1, "nation": 2, "customer": 3, "supplier": 4, "part": 5, "orders": 6, "lineitem": 7, "page": 8, "target": 9, "user": 10, "event_type": 11, "document": 12, "vector": 13, "shingle": 14, "conversation": 15, "turn": 16}


@dataclass(frozen=True)
class Graph:
    """Nodes and canonical edges (src < dst, each once); directed keeps the links as they were."""

    nodes: DataFrame
    edges: DataFrame
    directed: DataFrame | None = field(default=None)

    def arcs(self) -> DataFrame:
        """Both directions of every edge: src, dst, weight."""
        e = self.edges
        return e.select("src", "dst", "weight").unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "weight"))


def undirected(links: DataFrame) -> DataFrame:
    """Edges of a link table: no direction, no loops, parallel links once with their summed weight."""
    cols = {c for c in links.columns}
    weight = F.col("weight").cast("double") if "weight" in cols else F.lit(1.0)
    kind = F.col("kind") if "kind" in cols else F.lit("link")
    pairs = links.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), weight.alias("weight"), kind.alias("kind")).where("src < dst")
    return pairs.groupBy("src", "dst").agg(F.sum("weight").alias("weight"), F.min("kind").alias("kind"))


def graph_of(links: DataFrame, nodes: DataFrame | None = None, keep_directed: bool = False) -> Graph:
    edges = undirected(links)
    if nodes is None:
        ids = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
        nodes = ids.select("id", F.lit("node").alias("kind"), F.col("id").cast("string").alias("label"))
    return Graph(nodes, edges, links if keep_directed else None)
