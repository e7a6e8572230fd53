"""Compaction of clusters, and clusters of co-cited hubs."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from walkcluster.model import Graph, graph_of
from walkcluster.operators.measures import components, cut_sizes
from walkcluster.session import ship, written


def relabelled(c: DataFrame, groups: DataFrame) -> DataFrame:
    """c with clusters renamed by groups (cluster_id, bin); a bin is named by its least member."""
    moved = c.join(groups, "cluster_id", "left").withColumn("g", F.coalesce("bin", "cluster_id"))
    names = moved.groupBy("g").agg(F.min("id").alias("name"))
    return moved.join(names, "g").select("id", F.col("name").alias("cluster_id"))


def _next_fit(cap: int):
    def fill(table: pa.Table) -> pa.Table:
        table = table.sort_by([("n_nodes", "descending"), ("cluster_id", "ascending")])
        ids, sizes = table.column("cluster_id").to_numpy(), table.column("n_nodes").to_numpy()
        bins, room, name = np.zeros(len(ids), np.int64), 0, 0
        for k in range(len(ids)):
            if sizes[k] > room:
                room, name = cap, ids[k]
            room -= sizes[k]
            bins[k] = name
        return pa.table({"cluster_id": ids, "bin": bins})

    return fill


def tiny_shards(c: DataFrame, clusters_per_shard: int = 100_000) -> int:
    """Shards for compact_tiny: one task bundles at most about that many clusters."""
    return -(-c.select("cluster_id").distinct().count() // clusters_per_shard) or 1


def compact_tiny(g: Graph, c: DataFrame, cap: int, tiny_max: int | None = None, shards: int = 1) -> DataFrame:
    """Bundle the clusters of at most tiny_max nodes (half the cap) that no edge leaves; cut edges stay as they are."""
    ship(c.sparkSession)
    tiny = cut_sizes(g, c).where((F.col("cut") == 0) & (F.col("n_nodes") <= (tiny_max or max(1, cap // 2))))
    dealt = tiny.select("cluster_id", "n_nodes", F.pmod(F.xxhash64("cluster_id"), F.lit(shards)).alias("shard"))
    bins = dealt.groupBy("shard").applyInArrow(_next_fit(cap), "cluster_id long, bin long")
    return relabelled(c, bins)


def compact_adjacent(g: Graph, c: DataFrame, cap: int, max_rounds: int = 20) -> DataFrame:
    """Merge clusters that choose each other as heaviest neighbour while the cap allows; makes the summary denser."""
    from walkcluster.operators.summary import superedges

    for _ in range(max_rounds):
        sizes = c.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))
        e = superedges(g, c)
        both = e.select(F.col("csrc").alias("a"), F.col("cdst").alias("b"), "n_edges").unionByName(e.select(F.col("cdst").alias("a"), F.col("csrc").alias("b"), "n_edges"))
        fits = both.join(sizes.select(F.col("cluster_id").alias("a"), F.col("n").alias("na")), "a").join(sizes.select(F.col("cluster_id").alias("b"), F.col("n").alias("nb")), "b").where(F.col("na") + F.col("nb") <= cap)
        pick = fits.groupBy("a").agg(F.max_by("b", F.struct("n_edges", -F.least("a", "b"), -F.greatest("a", "b"))).alias("b"))
        pairs = written(pick.alias("x").join(pick.alias("y"), (F.col("x.a") == F.col("y.b")) & (F.col("x.b") == F.col("y.a"))).select(F.col("x.a").alias("cluster_id"), F.least("x.a", "x.b").alias("bin")), "pairs")
        if not pairs.limit(1).count():
            break
        c = written(relabelled(c, pairs), "adjacent")
    return c


def cocitation_counts(directed: DataFrame, min_citations: int = 1) -> DataFrame:
    """a, b, n: how many nodes link to both; only targets with min_citations links."""
    links = directed.select("src", "dst").distinct()
    cited = links.groupBy("dst").agg(F.count(F.lit(1)).alias("k")).where(F.col("k") >= min_citations).select("dst")
    kept = links.join(cited, "dst")
    x, y = kept.select("src", F.col("dst").alias("a")), kept.select("src", F.col("dst").alias("b"))
    return x.join(y, "src").where("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("n"))


def hub_nodes(directed: DataFrame, min_citations: int) -> DataFrame:
    """id, citations of the nodes with at least min_citations distinct citing nodes."""
    return directed.select("src", "dst").distinct().groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("citations")).where(F.col("citations") >= min_citations)


def cocitation_clusters(directed: DataFrame, min_citations: int, min_common: int, cap: int) -> DataFrame:
    """id, cluster_id of hubs: those co-cited min_common times together, split at the cap."""
    hubs = hub_nodes(directed, min_citations)
    pairs = cocitation_counts(directed, min_citations).where(F.col("n") >= min_common)
    links = graph_of(pairs.select(F.col("a").alias("src"), F.col("b").alias("dst")), hubs.select("id", F.lit("hub").alias("kind"), F.col("id").cast("string").alias("label")))
    parts = components(links)
    piece = F.floor((F.row_number().over(Window.partitionBy("component").orderBy("id")) - 1) / cap)
    cut = parts.withColumn("piece", piece)
    return cut.select("id", F.min("id").over(Window.partitionBy("component", "piece")).alias("cluster_id"))
