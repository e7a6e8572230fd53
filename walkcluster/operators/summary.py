"""The summary graph of a clustering, the cluster store, and measures of both."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walkcluster.model import Graph
from walkcluster.session import fresh_path, save, written


def superedges(g: Graph, c: DataFrame) -> DataFrame:
    """csrc < cdst, n_edges, min_weight of every pair of clusters with an edge between them."""
    a = c.select(F.col("id").alias("src"), F.col("cluster_id").alias("ca"))
    b = c.select(F.col("id").alias("dst"), F.col("cluster_id").alias("cb"))
    rows = g.edges.select("src", "dst", "weight").join(a, "src").join(b, "dst").where("ca <> cb")
    return rows.groupBy(F.least("ca", "cb").alias("csrc"), F.greatest("ca", "cb").alias("cdst")).agg(F.count(F.lit(1)).alias("n_edges"), F.min("weight").alias("min_weight"))


def cluster_sizes(c: DataFrame) -> DataFrame:
    """clusters, max_size, avg_size."""
    per = c.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))
    return per.agg(F.count(F.lit(1)).alias("clusters"), F.max("n").alias("max_size"), F.avg("n").alias("avg_size"))


def compression(g: Graph, c: DataFrame) -> DataFrame:
    """One row: nodes, edges, clusters, superedges, edge_compression, node_compression, density, inner_share, max_size."""
    nodes = g.nodes.agg(F.count(F.lit(1)).alias("nodes"))
    edges = g.edges.agg(F.count(F.lit(1)).alias("edges"))
    s = superedges(g, c).agg(F.count(F.lit(1)).alias("superedges"), F.coalesce(F.sum("n_edges"), F.lit(0)).alias("cut_edges"))
    row = nodes.crossJoin(edges).crossJoin(cluster_sizes(c)).crossJoin(s)
    share = lambda a, b: F.try_divide(F.col(a).cast("double"), F.col(b).cast("double"))
    return row.select("nodes", "edges", "clusters", "superedges", "max_size", share("edges", "superedges").alias("edge_compression"), share("nodes", "clusters").alias("node_compression"), share("superedges", "clusters").alias("density"), (1 - share("cut_edges", "edges")).alias("inner_share"))


def summary_distance_shift(g: Graph, before: DataFrame, after: DataFrame, starts: DataFrame, hops: int = 4) -> DataFrame:
    """Short-cut paths of a clustering against another: d_before, d_after, nodes.

    Counts (start, node) pairs by the steps between their clusters on both summary graphs; null is farther than hops. starts
    (id) is a stated set of nodes. Nodes are counted by pairs of clusters first, so no step holds starts x nodes rows.
    """
    far = []
    for c, name in ((before, "before"), (after, "after")):
        e = superedges(g, c)
        arcs = written(e.select(F.col("csrc").alias("a"), F.col("cdst").alias("b")).unionByName(e.select(F.col("cdst").alias("a"), F.col("csrc").alias("b"))), "summary")
        reached = written(starts.join(c, "id").select(F.col("id").alias("start"), F.col("cluster_id").alias("at"), F.lit(0).alias("d")), "reached")
        for step in range(1, hops + 1):
            new = reached.where(F.col("d") == step - 1).join(arcs, F.col("at") == F.col("a")).select("start", F.col("b").alias("at")).distinct()
            new = new.join(reached, ["start", "at"], "left_anti").withColumn("d", F.lit(step))
            reached = reached.unionByName(written(new, "reached"))
        far.append(reached.select("start", F.col("at").alias(name), F.col("d").alias(f"d_{name}")))
    shared = before.select("id", F.col("cluster_id").alias("before")).join(after.select("id", F.col("cluster_id").alias("after")), "id").groupBy("before", "after").agg(F.count(F.lit(1)).alias("nodes"))
    shared = written(shared, "shared")
    x, y = (f.join(shared, on).select("start", "before", "after", "nodes", d) for f, on, d in ((far[0], "before", "d_before"), (far[1], "after", "d_after")))
    both = x.join(y.select("start", "before", "after", F.col("nodes").alias("n"), "d_after"), ["start", "before", "after"], "full")
    return both.groupBy("d_before", "d_after").agg(F.sum(F.coalesce("nodes", "n")).alias("nodes"))


def cover_audit(g: Graph, c: DataFrame, cap: int) -> DataFrame:
    """One row of counts a valid cover has at fixed values: missing, doubled, over_cap, foreign."""
    ids = g.nodes.select("id")
    missing = ids.join(c, "id", "left_anti").agg(F.count(F.lit(1)).alias("missing"))
    doubled = c.groupBy("id").agg(F.count(F.lit(1)).alias("k")).where("k > 1").agg(F.count(F.lit(1)).alias("doubled"))
    over = c.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > cap).agg(F.count(F.lit(1)).alias("over_cap"))
    foreign = c.join(ids, "id", "left_anti").agg(F.count(F.lit(1)).alias("foreign"))
    return missing.crossJoin(doubled).crossJoin(over).crossJoin(foreign)


def abandoned_nodes(g: Graph, c: DataFrame) -> DataFrame:
    """id, cluster_id of nodes with neighbours but none in their own cluster."""
    arcs = g.arcs().select("src", "dst")
    a = c.select(F.col("id").alias("src"), F.col("cluster_id").alias("ca"))
    b = c.select(F.col("id").alias("dst"), F.col("cluster_id").alias("cb"))
    rows = arcs.join(a, "src").join(b, "dst").groupBy("src", "ca").agg(F.count_if(F.col("ca") == F.col("cb")).alias("inside"))
    return rows.where("inside = 0").select(F.col("src").alias("id"), F.col("ca").alias("cluster_id"))


#: What a store holds.
STORED = ("nodes", "arcs", "summary")
#: Sorted arcs take 4 to 5 bytes each in files of this kind, 9 in Spark's usual ones.
PACKED = {"parquet.enable.dictionary": "false"}


def _bucket(buckets: int, col: str = "cluster_id"):
    return F.pmod(F.xxhash64(col), F.lit(buckets)).cast("int")


def _cluster_arcs(g: Graph, c: DataFrame) -> DataFrame:
    """src, dst, weight, cluster_id, dst_cluster, dst_kind of both directions of every edge."""
    ends = c.join(g.nodes.select("id", "kind"), "id", "left")
    a = ends.select(F.col("id").alias("a"), F.col("cluster_id").alias("ca"), F.col("kind").alias("ka"))
    b = ends.select(F.col("id").alias("b"), F.col("cluster_id").alias("cb"), F.col("kind").alias("kb"))
    rows = g.edges.select(F.col("src").alias("a"), F.col("dst").alias("b"), "weight").join(a, "a").join(b, "b")
    arc = lambda x, y: F.struct(F.col(x).alias("src"), F.col(y).alias("dst"), "weight", F.col(f"c{x}").alias("cluster_id"), F.col(f"c{y}").alias("dst_cluster"), F.col(f"k{y}").alias("dst_kind"))
    return rows.select(F.explode(F.array(arc("a", "b"), arc("b", "a"))).alias("x")).select("x.*")


def write_cluster_store(g: Graph, c: DataFrame, path: str, buckets: int = 16, only: tuple[str, ...] = STORED, turns: int = 4) -> None:
    """Nodes and arcs laid out by cluster, and the summary graph's arcs (both directions).

    Opening a cluster reads one bucket and the row groups that hold it. Arcs are dealt in turns, each a share of the
    edges by a hash, so that only a share of them lies in shuffle files at a time.
    """
    if "nodes" in only:
        laid_out(g.nodes.join(c, "id"), f"{path}/nodes", buckets)
    if "arcs" in only:
        for turn in range(turns):
            share = Graph(g.nodes, g.edges.where(F.pmod(F.xxhash64("src", "dst"), F.lit(turns)) == turn))
            laid_out(_cluster_arcs(share, c), f"{path}/arcs", buckets, ["src", "dst"])
    if "summary" in only:
        e = superedges(g, c)
        both = e.select("csrc", "cdst", F.col("min_weight").alias("weight")).unionByName(e.select(F.col("cdst").alias("csrc"), F.col("csrc").alias("cdst"), F.col("min_weight").alias("weight")))
        save(both, f"{path}/summary")
    g.edges.sparkSession.createDataFrame([(buckets,)], "buckets int").coalesce(1).write.parquet(f"{path}/manifest")


def laid_out(df: DataFrame, path: str, buckets: int, order: list[str] | None = None) -> None:
    """Add rows to a store's table, by bucket and cluster."""
    rows = df.withColumn("bucket", _bucket(buckets)).repartition("bucket").sortWithinPartitions("bucket", "cluster_id", *(order or []))
    save(rows, path, mode="append", partition="bucket", **PACKED)


def cluster_store(g: Graph, c: DataFrame, buckets: int = 16, only: tuple[str, ...] = STORED) -> str:
    """The path of a new store of g under the clustering c in the shared folder."""
    path = fresh_path(g.edges.sparkSession, "store")
    write_cluster_store(g, c, path, buckets, only)
    return path


def store_buckets(spark: SparkSession, path: str, ids: DataFrame) -> tuple[list[int], int]:
    """The buckets that hold the clusters in ids (cluster_id), at most as many as the store has, and how many that is."""
    buckets = spark.read.parquet(f"{path}/manifest").first().buckets
    return sorted(r.b for r in ids.select(_bucket(buckets).alias("b")).distinct().collect()), buckets


def bucket_rows(spark: SparkSession, path: str, wanted: list[int], what: str = "arcs") -> DataFrame:
    """The arcs or nodes in some buckets."""
    return spark.read.parquet(f"{path}/{what}").where(F.col("bucket").isin(wanted)).drop("bucket")


def store_part(spark: SparkSession, path: str, ids: DataFrame, what: str = "arcs") -> DataFrame:
    """The arcs or nodes of the clusters in ids (cluster_id, with any other columns), from their buckets only."""
    return bucket_rows(spark, path, store_buckets(spark, path, ids)[0], what).join(ids, "cluster_id")


def open_clusters(spark: SparkSession, path: str, ids: list[int], what: str = "arcs") -> DataFrame:
    """The arcs or nodes of some clusters; ids is a caller's short list."""
    rows = spark.createDataFrame([(i,) for i in ids], "cluster_id long")
    return store_part(spark, path, rows, what).where(F.col("cluster_id").isin(ids))
