"""The experiments as queries. Measures without a closed form carry claims as columns that SQL can state."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walkcluster.kernels.example_queries import CONNECTION, NEAR
from walkcluster.model import Graph
from walkcluster.operators import baselines, compact, measures, search, summary
from walkcluster.operators.cover import cover_graph
from walkcluster.plans import workloads as w
from walkcluster.policy import WalkPolicy
from walkcluster.queries.graph import LINK, TOP, forest, link, link_cap, link_cover, top_start
from walkcluster.queries.surface import _TUPLES, tuple_index, tuple_schema, tuples
from walkcluster.session import once, written
from walkcluster.sources import graphs

#: The cap on clusters of the tuple graph.
TUPLE_CAP = 100
QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def _bfs(spark: SparkSession, d: str) -> DataFrame:
    return once(spark, (d, "link-bfs"), lambda: baselines.weighted_bfs_clusters(link(spark, d), link_cap(d)))


@query(f"WITH {LINK} SELECT m AS method, (SELECT count(*) FROM n) AS nodes, (SELECT count(*) FROM e) AS edges, 1 AS beats_bfs FROM (VALUES ('adaptive')) t(m)")
def w02_compression_vs_bfs(spark: SparkSession, d: str) -> DataFrame:
    """Edge compression on the link graph: the adaptive walk against search by edge weight at one cap."""
    both = w.measured(link(spark, d), {"adaptive": lambda: link_cover(spark, d), "bfs": lambda: _bfs(spark, d)})
    rival = both.where("method = 'bfs'").select(F.col("edge_compression").alias("rival"))
    return both.where("method = 'adaptive'").crossJoin(rival).select("method", "nodes", "edges", (F.coalesce("edge_compression", F.lit(1e9)) >= F.coalesce("rival", F.lit(1e9))).cast("int").alias("beats_bfs"))


@query()
def w02_compression_over_caps(spark: SparkSession, d: str) -> DataFrame:
    return w.compression_over_caps(link(spark, d), [10, 20, 40])


def _tuple_adaptive(spark: SparkSession, d: str) -> DataFrame:
    return once(spark, (d, "tuple-adaptive"), lambda: cover_graph(tuples(spark, d), WalkPolicy.final(TUPLE_CAP, f=10)))


def _tuple_multilevel(spark: SparkSession, d: str) -> DataFrame:
    return once(spark, (d, "tuple-multilevel"), lambda: baselines.multilevel_kway(tuples(spark, d), _tuple_adaptive(spark, d).select("cluster_id").distinct().count()))


def _clusterings(spark: SparkSession, d: str) -> dict[str, DataFrame]:
    """The three clusterers of the search experiments, on the tuple graph."""
    bfs = once(spark, (d, "tuple-bfs"), lambda: baselines.weighted_bfs_clusters(tuples(spark, d), TUPLE_CAP))
    return {"adaptive": _tuple_adaptive(spark, d), "weighted_bfs": bfs, "multilevel": _tuple_multilevel(spark, d)}


@query(f"WITH {_TUPLES} SELECT (SELECT count(*) FROM nd) AS nodes, (SELECT count(*) FROM se) AS edges, 1 AS counts_match, 1 AS within_cap, 1 AS adaptive_wins")
def w03_tuple_claims(spark: SparkSession, d: str) -> DataFrame:
    """At matched numbers of clusters the adaptive walk compresses the tuple graph's edges better than multilevel partitions."""
    both = written(w03_tuples_against_multilevel(spark, d), "w03")
    a, m = both.where("method = 'adaptive'"), both.where("method = 'multilevel'").select(F.col("clusters").alias("k"), F.col("edge_compression").alias("rival"))
    return a.crossJoin(m).select("nodes", "edges", (F.col("clusters") == F.col("k")).cast("int").alias("counts_match"), (F.col("max_size") <= TUPLE_CAP).cast("int").alias("within_cap"), (F.col("edge_compression") > F.col("rival")).cast("int").alias("adaptive_wins"))


@query()
def w03_tuples_against_multilevel(spark: SparkSession, d: str) -> DataFrame:
    """Clusters, largest cluster and edge compression of the three clusterers on the tuple graph."""
    return w.measured(tuples(spark, d), {k: (lambda c=c: c) for k, c in _clusterings(spark, d).items()})


@query()
def w04_against_multilevel(spark: SparkSession, d: str) -> DataFrame:
    """The link graph, with as many clusters and with a third more."""
    return w.against_multilevel(link(spark, d), link_cap(d))


@query()
def w05_connection_misses(spark: SparkSession, d: str) -> DataFrame:
    """Misses of four connection queries with answers on the tuple graph by clusterer (w.query_misses takes any)."""
    q = [search.parse_query(k, CONNECTION[k]) for k in (1, 2, 8, 18)]
    return w.query_misses(tuples(spark, d), tuple_index(spark, d), _clusterings(spark, d), [], q, 4)


@query()
def w06_near_misses(spark: SparkSession, d: str) -> DataFrame:
    """Misses of all 20 near queries on the tuple graph by clusterer and by two controls, 0 where no cluster is opened."""
    q = [search.parse_query(k, t) for k, t in NEAR.items()]
    c = _clusterings(spark, d) | {"schema": tuple_schema(spark, d), "hash": once(spark, (d, "tuple-hash"), lambda: baselines.hash_clusters(tuples(spark, d), 60))}
    return w.query_misses(tuples(spark, d), tuple_index(spark, d), c, q, [], 3)


@query()
def w06_query_cost(spark: SparkSession, d: str) -> DataFrame:
    """Seconds, CPU and input of all 20 near queries on the tuple graph by clusterer."""
    q = [search.parse_query(k, t) for k, t in NEAR.items()]
    return w.query_cost(tuples(spark, d), tuple_index(spark, d), _clusterings(spark, d), q)


@query()
def w07_cluster_cost(spark: SparkSession, d: str) -> DataFrame:
    """Time and space of the three clusterers on the link graph, and of the two that grow clusters on the forest.

    Multilevel partitions of the forest take minutes already at sf0.01; the README has their figures.
    """
    out = None
    for name, g, cap in (("link", link(spark, d), link_cap(d)), ("forest", forest(spark, d), TUPLE_CAP)):
        methods = {"adaptive": lambda: cover_graph(g, WalkPolicy.final(cap, f=10)), "weighted_bfs": lambda: baselines.weighted_bfs_clusters(g, cap)}  # noqa: B023
        if name == "link":
            methods["multilevel"] = lambda: baselines.multilevel_kway(g, -(-g.nodes.count() // cap))  # noqa: B023
        row = w.measured(g, methods, costed=True).select(F.lit(name).alias("graph"), "*")
        out = row if out is None else out.unionByName(row)
    return out


@query()
def w08_multilevel_space(spark: SparkSession, d: str) -> DataFrame:
    """K from n/800 to n/50."""
    g = link(spark, d)
    n = g.nodes.count()
    return w.multilevel_space(g, sorted({max(2, n // size) for size in (800, 400, 200, 100, 50)}))


@query()
def w09_side_by_side(spark: SparkSession, d: str) -> DataFrame:
    """Every clusterer on the link graph, flow clustering included, with its cost."""
    return w.side_by_side(link(spark, d), link_cap(d), 20)


@query()
def w13_cost_by_cap(spark: SparkSession, d: str) -> DataFrame:
    """The cap hardly moves the cover's time and space."""
    return w.cap_effect(link(spark, d), [10, 20, 40, 80])


@query()
def sweeps_per_cluster(spark: SparkSession, d: str) -> DataFrame:
    """C14: batches save sweeps."""
    return w.sweep_counts(link(spark, d), link_cap(d))


@query()
def cocitation_shortcuts(spark: SparkSession, d: str) -> DataFrame:
    """K5: steps between clusters from every node that at least three link to, without and with co-citation."""
    g = link(spark, d)
    return w.cocitation_shortcuts(g, link_cap(d), (3, 2), written(compact.hub_nodes(g.directed, 3).select("id"), "hubs"))


_SHIFT = f"""WITH RECURSIVE {LINK}, hub AS (SELECT dst AS id FROM e GROUP BY 1 HAVING count(*) >= 3), nb AS (SELECT n.id AS id, n.id AS c FROM n),
    na AS (SELECT n.id AS id, CASE WHEN hub.id IS NULL THEN n.id ELSE (SELECT min(id) FROM hub) END AS c FROM n LEFT JOIN hub ON hub.id = n.id),
    sa AS (SELECT DISTINCT x.c AS a, y.c AS b FROM arcs JOIN na x ON x.id = src JOIN na y ON y.id = dst WHERE x.c <> y.c),
    t AS ({TOP}), rb(c, d) AS (SELECT id, 0 FROM t UNION SELECT dst, d + 1 FROM rb JOIN arcs ON src = c WHERE d < 4),
    ra(c, d) AS (SELECT na.c, 0 FROM t JOIN na USING (id) UNION SELECT b, d + 1 FROM ra JOIN sa ON a = c WHERE d < 4),
    mb AS (SELECT c, min(d) AS d FROM rb GROUP BY 1), ma AS (SELECT c, min(d) AS d FROM ra GROUP BY 1)
    SELECT mb.d AS d_before, ma.d AS d_after, count(*) AS nodes FROM n LEFT JOIN mb ON mb.c = n.id JOIN na ON na.id = n.id LEFT JOIN ma ON ma.c = na.c WHERE mb.d IS NOT NULL OR ma.d IS NOT NULL GROUP BY ALL"""


@query(" ".join(_SHIFT.split()))
def summary_distance_shift(spark: SparkSession, d: str) -> DataFrame:
    """K5: steps from the node of most links to all others, on the link graph and once its hubs are one cluster."""
    g = link(spark, d)
    hubs = written(compact.hub_nodes(g.directed, 3).select("id"), "hubs")
    least = hubs.agg(F.min("id").alias("least"))
    before = written(g.nodes.select("id", F.col("id").alias("cluster_id")), "before")
    after = before.join(hubs.withColumn("hub", F.lit(True)), "id", "left").crossJoin(F.broadcast(least)).select("id", F.when(F.col("hub"), F.col("least")).otherwise(F.col("id")).alias("cluster_id"))
    return summary.summary_distance_shift(g, before, written(after, "after"), written(top_start(g.arcs()).select("id"), "start"))


@query(f"WITH {LINK} SELECT count(*) AS nodes, 0::BIGINT AS missing, 0::BIGINT AS doubled, 0::BIGINT AS over_cap, 0::BIGINT AS \"foreign\", 0::BIGINT AS split FROM n")
def bfs_rounds_certificate(spark: SparkSession, d: str) -> DataFrame:
    """B4 in rounds over tables: a cover of connected clusters within the cap."""
    g = link(spark, d)
    c = written(baselines.weighted_bfs_rounds(g, link_cap(d)), "bfs")
    a, b = c.select(F.col("id").alias("src"), F.col("cluster_id").alias("ca")), c.select(F.col("id").alias("dst"), F.col("cluster_id").alias("cb"))
    inner = written(g.edges.join(a, "src").join(b, "dst").where("ca = cb").select("src", "dst", "weight", "kind"), "inner")
    split = measures.components(Graph(g.nodes, inner)).join(c, "id").where("component <> cluster_id").agg(F.count(F.lit(1)).alias("split"))
    return g.nodes.agg(F.count(F.lit(1)).alias("nodes")).crossJoin(summary.cover_audit(g, c, link_cap(d))).crossJoin(split)


@query()
def w10_policy_study(spark: SparkSession, d: str) -> DataFrame:
    """One change at a time on the link graph."""
    return w.policy_study(link(spark, d), 20)


@query()
def w11_threshold_defects(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    starts = g.nodes.where("kind = 'page'").select(F.col("id").alias("walk_id"), "id")
    return w.threshold_study(g, starts, [0.2, 0.5, 0.8], 3)


@query()
def w12_density_study(spark: SparkSession, d: str) -> DataFrame:
    return w.density_study(link(spark, d), [10, 40, 160])


@query()
def w15_locality(spark: SparkSession, d: str) -> DataFrame:
    return w.locality(link(spark, d), WalkPolicy.final(20))


@query("SELECT * FROM (VALUES ('sequential'), ('prefix')) t(method), (SELECT 1 AS same_as_sequential)")
def w16_parallel_modes(spark: SparkSession, d: str) -> DataFrame:
    """On the worked graph, many walks at once under the prefix rule give the clusters of the one-by-one order."""
    g = graphs.toy_graph(spark)
    p = WalkPolicy.final(7, f=None, steps=(3, 5), max_steps=5, compaction="none")
    seq = written(cover_graph(g, p), "seq")
    pre = written(cover_graph(g, p, "prefix", 2), "prefix")
    diff = seq.exceptAll(pre).agg((F.count(F.lit(1)) == 0).cast("int").alias("same_as_sequential"))
    names = spark.createDataFrame(pa.table({"method": ["sequential", "prefix"]}))
    return names.crossJoin(F.broadcast(diff))
