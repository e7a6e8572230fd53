"""The experiments, re-expressed on the given tables: each returns a table of measures."""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walkcluster.model import Graph
from walkcluster.operators import baselines, cost, cover, measures, search, summary, sweep, walk
from walkcluster.policy import WalkPolicy
from walkcluster.session import written


def measured(g: Graph, methods: dict[str, Callable[[], DataFrame]], costed: bool = False) -> DataFrame:
    """compression of each method's clustering, one row per name (with the cost of making it if costed)."""
    spark = g.edges.sparkSession
    size = cost.graph_mb(g) if costed else 0.0
    out = None
    for name, make in methods.items():
        c, spent = cost.measured_cost(spark, lambda: written(make(), "clusters"))  # noqa: B023
        more = [F.lit(v).alias(k) for k, v in spent.items()] + [F.lit(spent["peak_mb"] / size).alias("peak_of_graph")] if costed else []
        row = summary.compression(g, c).select(F.lit(name).alias("method"), "*", *more)
        out = row if out is None else out.unionByName(row)
    return out


def compression_over_caps(g: Graph, caps: list[int], **policy) -> DataFrame:
    """The adaptive walk against search by edge weight, over caps."""
    methods: dict[str, Callable[[], DataFrame]] = {}
    parts = written(measures.components(g), "parts")
    for s in caps:
        methods[f"adaptive_{s}"] = lambda s=s: cover.cover_graph(g, WalkPolicy.final(s, **policy), parts=parts)
        methods[f"weighted_bfs_{s}"] = lambda s=s: baselines.weighted_bfs_clusters(g, s, parts=parts)
    return measured(g, methods)


def against_multilevel(g: Graph, cap: int, factors: tuple[float, ...] = (1.0, 4 / 3), **policy) -> DataFrame:
    """The adaptive walk against multilevel partitions of as many clusters, and of a third more."""
    ours = written(cover.cover_graph(g, WalkPolicy.final(cap, **policy)), "ours")
    n = ours.select("cluster_id").distinct().count()
    methods: dict[str, Callable[[], DataFrame]] = {"adaptive": lambda: ours}
    for f in factors:
        methods[f"multilevel_{round(n * f)}"] = lambda f=f: baselines.multilevel_kway(g, max(1, round(n * f)), coarse_to=200)
    return measured(g, methods)


def query_misses(g: Graph, index: DataFrame, clusterings: dict[str, DataFrame], near: list[search.Query], connect: list[search.Query], hops: int = 3, k: int = 10) -> DataFrame:
    """Cache misses of near and connection queries by clustering."""
    out = None
    for name, c in clusterings.items():
        store = summary.cluster_store(g, c)
        for what, queries in (("near", near), ("connection", connect)):
            if not queries:
                continue
            run = search.near_summary if what == "near" else search.connect_summary
            _, touches = run(g, c, index, queries, k, hops, store=store)
            asked = search.query_table(g.edges.sparkSession, queries).select("query_id").distinct()
            row = asked.join(search.cache_misses(touches), "query_id", "left").select(F.lit(name).alias("method"), F.lit(what).alias("kind"), "query_id", F.coalesce("misses", F.lit(0)).alias("misses"))
            out = row if out is None else out.unionByName(row)
    return out


def query_cost(g: Graph, index: DataFrame, clusterings: dict[str, DataFrame], queries: list[search.Query], near: bool = True, hops: int = 3, k: int = 10) -> DataFrame:
    """What all queries of a kind cost together by clustering, their misses beside; the stores are made before."""
    spark = g.edges.sparkSession
    run = search.near_summary if near else search.connect_summary
    rows = []
    for name, c in clusterings.items():
        store = summary.cluster_store(g, c)

        def ask() -> int:
            answers, touches = run(g, c, index, queries, k, hops, store=store)  # noqa: B023
            written(answers, "answers")
            return search.cache_misses(touches).agg(F.sum("misses")).first()[0] or 0

        misses, spent = cost.measured_cost(spark, ask)
        rows.append({"method": name, "queries": len(queries), "misses": misses, **spent})
    return cost.cost_table(spark, rows)


def sweep_counts(g: Graph, cap: int, **policy) -> DataFrame:
    """C14: clusters, and sweeps that the cover ran for them, under batches and with a sweep after every step."""
    parts = written(measures.components(g), "parts")
    out = None
    for name, p in (("batches", WalkPolicy.final(cap, **policy)), ("every_step", WalkPolicy.final(cap, steps=tuple(range(1, cap + 1)), **policy))):
        per = cover.cover_components(g, p, parts).groupBy("cluster_id").agg(F.first("sweeps").alias("sweeps"))
        row = per.agg(F.count(F.lit(1)).alias("clusters"), F.sum("sweeps").alias("sweeps")).select(F.lit(name).alias("method"), "*", (F.col("sweeps") / F.col("clusters")).alias("sweeps_per_cluster"))
        out = row if out is None else out.unionByName(row)
    return out


def cocitation_shortcuts(g: Graph, cap: int, cocitation: tuple[int, int], starts: DataFrame, hops: int = 4) -> DataFrame:
    """K5: paths between clusters of a cover with co-citation against those of one without."""
    plain = written(cover.cover_graph(g, WalkPolicy.final(cap)), "plain")
    gathered = written(cover.cover_graph(g, WalkPolicy.final(cap, cocitation=cocitation)), "gathered")
    return summary.summary_distance_shift(g, plain, gathered, starts, hops)


def policy_study(g: Graph, cap: int, names: list[str] | None = None, **base) -> DataFrame:
    """One change at a time to the final settings."""
    variants = WalkPolicy.variants(cap, **base)
    picked = names or list(variants)
    parts = written(measures.components(g), "parts")
    return measured(g, {k: (lambda p=variants[k]: cover.cover_graph(g, p, parts=parts)) for k in picked})


def threshold_study(g: Graph, starts: DataFrame, thetas: list[float], t0: int = 4, epsilon: int = 1 << 50) -> DataFrame:
    """How many starts find a cluster, and of what size, as the target conductance moves.

    One walk serves all targets: each takes the first good prefix of the earliest step that has one. Arcs of a hub are not
    spread out for every walk that has reached it (walk.pruned_step, walk.owned_arcs).
    """
    arcs = g.arcs().select("src", "dst")
    deg, total = written(measures.arc_degrees(arcs), "degrees"), arcs.agg(F.count(F.lit(1)).alias("total"))
    owned = written(walk.owned_arcs(arcs, deg), "owned")
    spark = arcs.sparkSession
    aims = spark.createDataFrame(pa.table({"theta": thetas}))
    state, hits = written(walk.initial_state(starts), "state"), None
    for s in range(1, t0 + 1):
        state = written(walk.pruned_step(state, arcs, deg, owned, (1, 2), epsilon), "state")
        good = sweep.sweep_profile(state, arcs, deg, 1 << 30, total, owned).join(F.broadcast(aims), F.col("phi") <= F.col("theta"))
        first = written(good.groupBy("theta", "walk_id").agg(F.min("j").alias("size")).withColumn("step", F.lit(s)), "first")
        hits = first if hits is None else hits.unionByName(first)
    per = hits.groupBy("theta", "walk_id").agg(F.min_by("size", "step").alias("size"))
    found = per.groupBy("theta").agg(F.count(F.lit(1)).alias("found"), F.avg("size").alias("avg_size"))
    return aims.join(found, "theta", "left").select("theta", F.coalesce("found", F.lit(0)).alias("found"), F.lit(starts.count()).alias("starts"), F.coalesce("avg_size", F.lit(0.0)).alias("avg_size"))


def density_study(g: Graph, parts: list[int]) -> DataFrame:
    """The fewer the clusters, the denser the summary and the farther a search spreads on it."""
    out = None
    for k in parts:
        c = written(baselines.hash_clusters(g, k), "parts")
        spread = search.search_spread(g, c, 2).agg(F.avg("reached").alias("reached"), F.count(F.lit(1)).alias("clusters"))
        row = summary.compression(g, c).select("clusters", "superedges", "density").crossJoin(spread.select((F.col("reached") / F.col("clusters")).alias("share_reached")))
        out = row if out is None else out.unionByName(row)
    return out


def cap_effect(g: Graph, caps: list[int], **policy) -> DataFrame:
    """Cost of the cover by cap, with what it made."""
    parts = written(measures.components(g), "parts")
    return measured(g, {f"cap_{s}": (lambda s=s: cover.cover_graph(g, WalkPolicy.final(s, **policy), parts=parts)) for s in caps}, costed=True)


def multilevel_space(g: Graph, ks: list[int]) -> DataFrame:
    """Rows that a multilevel partition of k parts holds besides the graph: boundary gains by node and part."""
    spark = g.edges.sparkSession
    rows = []
    for k in ks:
        c = written(baselines.multilevel_kway(g, k, coarse_to=max(200, 2 * k)), "parts")
        a, b = c.select(F.col("id").alias("src"), F.col("cluster_id").alias("ca")), c.select(F.col("id").alias("dst"), F.col("cluster_id").alias("cb"))
        gains = g.arcs().join(a, "src").join(b, "dst").where("ca <> cb").select("src", "cb").distinct().count()
        rows.append((k, c.select("cluster_id").distinct().count(), gains))
    return spark.createDataFrame(pa.table({"k": pa.array([r[0] for r in rows], pa.int64()), "parts": pa.array([r[1] for r in rows], pa.int64()), "gain_rows": pa.array([r[2] for r in rows], pa.int64())}))


def side_by_side(g: Graph, cap: int, k: int, flow: bool = True, **policy) -> DataFrame:
    """Every clusterer on one graph, with its cost."""
    methods: dict[str, Callable[[], DataFrame]] = {
        "adaptive": lambda: cover.cover_graph(g, WalkPolicy.final(cap, **policy)),
        "weighted_bfs": lambda: baselines.weighted_bfs_clusters(g, cap),
        "multilevel": lambda: baselines.multilevel_kway(g, k, coarse_to=200),
        "threshold_partition": lambda: baselines.threshold_partition(g, 0.4, 0.3, 3),
        "hash": lambda: baselines.hash_clusters(g, k),
    }
    if flow:
        methods["flow"] = lambda: baselines.markov_flow_clusters(g, 2.0, 1e-2, 8)[0]
    return measured(g, methods, costed=True)


def locality(g: Graph, policy: WalkPolicy) -> DataFrame:
    """Share of its component that a walk had touched when it ended."""
    parts = written(measures.components(g), "parts")
    sizes = parts.groupBy("component").agg(F.count(F.lit(1)).alias("n"))
    walks = cover.cover_components(g, policy, parts).groupBy("cluster_id").agg(F.first("active").alias("active"), F.min("id").alias("id"))
    return walks.join(parts, "id").join(sizes, "component").select("cluster_id", "active", "n", (F.col("active") / F.col("n")).alias("touched_share"))


def parallel_modes(spark: SparkSession, g: Graph, policy: WalkPolicy, walks: int = 4) -> DataFrame:
    """Clusters by mode of the cover."""
    methods = {"sequential": lambda: cover.cover_graph(g, policy), "prefix": lambda: cover.cover_graph(g, policy, "prefix", walks), "rounds": lambda: cover.cover_graph(g, policy, "rounds", walks)}
    return measured(g, methods)
