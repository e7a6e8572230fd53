"""Degrees, volumes, cuts, conductance, remainder graphs, components and balls."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from walkcluster.model import Graph
from walkcluster.session import drop_written, written


def degrees(g: Graph) -> DataFrame:
    """id, deg of every node, 0 for isolated ones."""
    found = g.arcs().groupBy("src").agg(F.count(F.lit(1)).alias("d"))
    return g.nodes.select("id").join(found, F.col("id") == F.col("src"), "left").select("id", F.coalesce("d", F.lit(0)).cast("long").alias("deg"))


def arc_degrees(arcs: DataFrame) -> DataFrame:
    """id, deg from arcs alone (no isolated nodes)."""
    return arcs.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("deg"))


def ratio(cut: Column, vol: Column, total: Column) -> Column:
    """Conductance of a cut; 0 where nothing is cut, whatever the volumes."""
    return F.when(cut == 0, F.lit(0.0)).otherwise(F.try_divide(cut.cast("double"), F.least(vol, total - vol).cast("double")))


def volume(g: Graph, members: DataFrame) -> DataFrame:
    """set_id, vol from rows of set_id, id."""
    return members.join(degrees(g), "id", "left").groupBy("set_id").agg(F.coalesce(F.sum("deg"), F.lit(0)).alias("vol"))


def cut_edges(g: Graph, members: DataFrame) -> DataFrame:
    """src, dst of the edges with one end among members (id)."""
    ids = members.select("id").distinct()
    a = ids.select(F.col("id").alias("src"), F.lit(True).alias("in_a"))
    b = ids.select(F.col("id").alias("dst"), F.lit(True).alias("in_b"))
    both = g.edges.select("src", "dst").join(a, "src", "left").join(b, "dst", "left")
    return both.where(F.coalesce("in_a", F.lit(False)) != F.coalesce("in_b", F.lit(False))).select("src", "dst")


def cut_sizes(g: Graph, c: DataFrame) -> DataFrame:
    """cluster_id, n_nodes, vol, cut, inner of every cluster."""
    a = c.select(F.col("id").alias("src"), F.col("cluster_id").alias("ca"))
    b = c.select(F.col("id").alias("dst"), F.col("cluster_id").alias("cb"))
    ends = g.edges.select("src", "dst").join(a, "src").join(b, "dst").select("ca", "cb")
    sides = ends.select(F.explode(F.when(F.col("ca") == F.col("cb"), F.array("ca")).otherwise(F.array("ca", "cb"))).alias("cluster_id"), (F.col("ca") != F.col("cb")).alias("crosses"))
    counts = sides.groupBy("cluster_id").agg(F.count_if("crosses").alias("cut"), F.count_if(~F.col("crosses")).alias("inner"))
    sizes = c.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n_nodes"))
    zero = lambda k: F.coalesce(k, F.lit(0)).alias(k)
    joined = sizes.join(counts, "cluster_id", "left").select("cluster_id", "n_nodes", zero("cut"), zero("inner"))
    return joined.select("cluster_id", "n_nodes", (F.col("cut") + 2 * F.col("inner")).alias("vol"), "cut", "inner")


def cluster_conductance(g: Graph, c: DataFrame) -> DataFrame:
    """cut_sizes with phi."""
    total = g.edges.agg((F.count(F.lit(1)) * 2).alias("total"))
    return cut_sizes(g, c).crossJoin(F.broadcast(total)).select("cluster_id", "n_nodes", "vol", "cut", "inner", ratio(F.col("cut"), F.col("vol"), F.col("total")).alias("phi"))


def conductance(g: Graph, members: DataFrame) -> DataFrame:
    """One row for a node set: vol, cut, phi."""
    rest = g.nodes.select("id").join(members.select("id").distinct().withColumn("m", F.lit(1)), "id", "left")
    return cluster_conductance(g, rest.select("id", F.coalesce("m", F.lit(0)).cast("long").alias("cluster_id"))).where("cluster_id = 1").select("vol", "cut", "phi")


def remainder(g: Graph, assigned: DataFrame) -> Graph:
    """The graph without the assigned nodes (id)."""
    gone = assigned.select("id")
    edges = g.edges.join(gone.withColumnRenamed("id", "src"), "src", "left_anti").join(gone.withColumnRenamed("id", "dst"), "dst", "left_anti")
    return Graph(g.nodes.join(gone, "id", "left_anti"), edges.select("src", "dst", "weight", "kind"))


def components(g: Graph) -> DataFrame:
    """id, component (the smallest id reachable). Labels pass over edges, then along labels."""
    arcs = written(g.arcs().select("src", "dst"), "arcs")
    labels = written(g.nodes.select("id", F.col("id").alias("label")), "labels")
    while True:
        near = arcs.join(labels.withColumnRenamed("id", "dst"), "dst").groupBy(F.col("src").alias("id")).agg(F.min("label").alias("near"))
        passed = labels.join(near, "id", "left").select("id", F.col("label").alias("old"), F.least("label", F.coalesce("near", "label")).alias("next"))
        jump = labels.select(F.col("id").alias("next"), F.col("label").alias("far"))
        new = written(passed.join(jump, "next").select("id", F.least("next", "far").alias("label"), "old"), "labels")
        moved = new.where("label <> old").limit(1).count()
        drop_written(labels)
        path = new._wc_path
        labels = new.select("id", "label")
        labels._wc_path = path
        if not moved:
            drop_written(arcs)
            return labels.select("id", F.col("label").alias("component"))


def ball(g: Graph, starts: DataFrame, hops: int) -> DataFrame:
    """start, id, hop: nodes within hops of each start (id)."""
    arcs = g.arcs().select("src", "dst")
    seen = starts.select(F.col("id").alias("start"), "id", F.lit(0).alias("hop"))
    for h in range(1, hops + 1):
        far = seen.where(F.col("hop") == h - 1).join(arcs, F.col("id") == F.col("src")).select("start", F.col("dst").alias("id"), F.lit(h).alias("hop"))
        seen = seen.unionByName(far).groupBy("start", "id").agg(F.min("hop").alias("hop"))
    return seen
