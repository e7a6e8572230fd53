"""Covering a graph with clusters: per component in tasks, or in rounds of many walks over tables."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from walkcluster.kernels import local
from walkcluster.model import Graph
from walkcluster.operators.compact import cocitation_clusters, compact_adjacent, compact_tiny, tiny_shards
from walkcluster.operators.measures import arc_degrees, components, remainder
from walkcluster.operators.sweep import aware_profile, best_prefix_cluster, sweep_profile
from walkcluster.operators.walk import initial_state, step
from walkcluster.policy import WalkPolicy
from walkcluster.session import drop_written, ship, written

KERNEL = "id long, cluster_id long, phi double, sweeps int, active long, fallbacks int"


def _capped(state: DataFrame, cap: int | None) -> DataFrame:
    if cap is None:
        return state.withColumn("capped", F.lit(False))
    return state.withColumn("capped", F.count(F.lit(1)).over(Window.partitionBy("walk_id")) >= cap)


def walk_totals(arcs: DataFrame, starts: DataFrame, parts: DataFrame | None) -> DataFrame:
    """walk_id, component, total: the volume that is left of each start's component, or of the graph (component 0) without parts."""
    if parts is None:
        return starts.select("walk_id", F.lit(0).cast("long").alias("component")).crossJoin(F.broadcast(arcs.agg(F.count(F.lit(1)).alias("total"))))
    of = parts.select("id", "component")
    volume = arcs.join(of.withColumnRenamed("id", "src"), "src").groupBy("component").agg(F.count(F.lit(1)).alias("total"))
    return starts.join(of, "id").join(volume, "component").select("walk_id", "component", "total")


def adaptive_walks(arcs: DataFrame, starts: DataFrame, policy: WalkPolicy, parts: DataFrame | None = None) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """Adaptive walks from all starts (walk_id, id) at once, over tables.

    parts (id, component): cuts are held against the volume of the start's component; without
    them against that of the graph.

    Gives the best prefixes (walk_id, batch, j, size, cut, vol, phi, fallback), their members
    (walk_id, id), the trace (one row per walk and batch) and the last states (walk_id, id, mass).
    """
    if policy.spreaders != "all":
        raise ValueError("tables spread from all active nodes; single-node spreading runs in the kernel")
    deg = arc_degrees(arcs)
    total = written(walk_totals(arcs, starts, parts).select("walk_id", "total"), "totals")
    state = _capped(initial_state(starts), None)
    best = members = trace = None
    last = None
    steps = 0
    for batch, (end, over) in enumerate(policy.batch_ends(), 1):
        if policy.on_cap == "end_batch":  # a capped walk rests until the next batch only
            state = state.withColumn("capped", F.lit(False))
        while steps < end:
            moving, held = state.where("NOT capped").drop("capped"), state.where("capped").drop("capped")
            new = step(moving, arcs, deg, policy.spread)
            if policy.active_cap is not None:
                if policy.on_cap == "freeze":
                    held = step(held, arcs, deg, policy.spread, frozen=held.select("walk_id", "id"))
                new = new.unionByName(held)
            state = _capped(new, policy.active_cap)
            steps += 1
        state = written(state, "walks")
        found, who = best_prefix_cluster(state.drop("capped"), arcs, deg, policy.max_cluster_size, total, "aware" if policy.abandoned == "aware" else "none", policy.tie, policy.min_cluster_size, starts if policy.must_contain_start else None)
        facts = state.groupBy("walk_id").agg(F.count(F.lit(1)).alias("active"), F.first("capped").alias("capped"))
        now = found.join(facts, "walk_id").withColumn("batch", F.lit(batch)).withColumn("steps", F.lit(end))
        if best is None:
            now = now.withColumn("stop", F.lit(""))
        else:
            now = now.join(best.select("walk_id", F.col("phi").alias("last_phi")), "walk_id").withColumn("stop", F.when(F.col("phi") >= F.col("last_phi"), "not_smaller").otherwise("")).drop("last_phi")
        finish = policy.on_cap == "finish"
        now = now.withColumn("stop", F.when(F.col("stop") != "", F.col("stop")).when(F.col("capped") & F.lit(finish), "cap").when(F.lit(over), "max_steps").otherwise(""))
        now = written(now, "found")
        row = now.select("walk_id", "batch", "steps", "active", "j", "size", "phi", "stop", "fallback")
        trace = row if trace is None else trace.unionByName(row)
        better = now.where("stop <> 'not_smaller'").drop("active", "capped", "steps", "stop")
        new_members = written(who.join(better.select("walk_id"), "walk_id", "left_semi"), "members")
        if best is None:
            best, members, last = better, new_members, state.select("walk_id", "id", "mass")
        else:
            ids = better.select("walk_id")
            best = written(best.join(ids, "walk_id", "left_anti").unionByName(better), "best")
            members = written(members.join(ids, "walk_id", "left_anti").unionByName(new_members), "members")
            last = written(last.join(state.select("walk_id").distinct(), "walk_id", "left_anti").unionByName(state.select("walk_id", "id", "mass")), "last")
        on = now.where("stop = ''").select("walk_id")
        if over or not on.limit(1).count():
            break
        state = written(state.join(on, "walk_id", "left_semi"), "walks")
    if policy.abandoned == "post":
        members = absorb_abandoned(arcs, deg, members)
    return best, members, trace, last


def abandoned_of(arcs: DataFrame, deg: DataFrame, members: DataFrame) -> DataFrame:
    """walk_id, id of nodes outside a member set whose neighbours are all inside."""
    near = members.join(arcs.select(F.col("src").alias("id"), "dst"), "id").groupBy("walk_id", F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("known"))
    outside = near.join(members, ["walk_id", "id"], "left_anti")
    return outside.join(deg, "id").where("known = deg").select("walk_id", "id")


def absorb_abandoned(arcs: DataFrame, deg: DataFrame, members: DataFrame) -> DataFrame:
    """Members with the nodes they abandon; sizes may pass the cap."""
    return members.unionByName(abandoned_of(arcs, deg, members))


def cover_components(g: Graph, policy: WalkPolicy, parts: DataFrame | None = None) -> DataFrame:
    """The exact one-after-another cover of every component, each in one task: KERNEL rows.

    Volumes are the component's own; with volume_scope='graph' they are the whole remainder's, so that all
    components are one after another in one task (small graphs only). Isolated nodes are clusters
    of their own and need no task.
    """
    ship(g.edges.sparkSession)
    if policy.volume_scope == "graph":
        parts = g.nodes.select("id", F.lit(0).cast("long").alias("component"))
    parts = components(g) if parts is None else parts
    rows = g.edges.select("src", "dst", "weight").join(parts.select(F.col("id").alias("src"), "component"), "src")

    def run(table: pa.Table) -> pa.Table:
        src, dst = table.column("src").to_numpy(), table.column("dst").to_numpy()
        one = local.LocalGraph(np.concatenate([src, dst]), src, dst)
        number, walks = local.cover(one, policy)
        first = np.full(len(walks), np.iinfo(np.int64).max)
        np.minimum.at(first, number, one.ids)
        take = lambda f: np.array([f(w) for w in walks])[number]
        return pa.table({"id": one.ids, "cluster_id": first[number], "phi": take(lambda w: float(w.phi)), "sweeps": take(lambda w: w.sweeps).astype(np.int32), "active": take(lambda w: w.active), "fallbacks": take(lambda w: w.fallbacks).astype(np.int32)})

    done = rows.groupBy("component").applyInArrow(run, KERNEL)
    ends = g.edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    alone = g.nodes.select("id").join(ends, "id", "left_anti").select("id", F.col("id").alias("cluster_id"), F.lit(0.0).alias("phi"), F.lit(0).alias("sweeps"), F.lit(1).cast("long").alias("active"), F.lit(0).alias("fallbacks"))
    return done.unionByName(alone)


def _prefix_accepted(arcs: DataFrame, best: DataFrame, members: DataFrame, last: DataFrame, starts: DataFrame, policy: WalkPolicy, parts: DataFrame | None) -> DataFrame:
    """walk_id of the longest run of walks, by priority, that come out as one after another would."""
    active = last.select("walk_id", "id")
    hop = lambda x: x.unionByName(x.join(arcs.select(F.col("src").alias("id"), "dst"), "id").select("walk_id", F.col("dst").alias("id"))).distinct()
    halo = hop(active) if policy.abandoned == "none" else hop(hop(active))
    taken = members.select(F.col("walk_id").alias("other"), "id")
    hit = halo.join(taken, "id").where("other < walk_id").select("walk_id").distinct().withColumn("bad", F.lit(1))
    lost = starts.join(members, ["walk_id", "id"], "left_anti").select((F.col("walk_id") + 1).alias("walk_id")).withColumn("bad", F.lit(1))
    deg, totals = arc_degrees(arcs), written(walk_totals(arcs, starts, parts), "totals")
    profile = aware_profile if policy.abandoned == "aware" else sweep_profile
    widest = profile(last, arcs, deg, policy.max_cluster_size, totals.select("walk_id", "total")).groupBy("walk_id").agg(F.max("vol").alias("widest"))
    before = Window.partitionBy("component").orderBy("walk_id").rowsBetween(Window.unboundedPreceding, -1)
    gone = best.join(totals, "walk_id").withColumn("gone", F.coalesce(F.sum(F.col("vol") + F.col("cut")).over(before), F.lit(0)))
    wide = gone.join(widest, "walk_id").where("gone > 0 AND 2 * widest > total - gone").select("walk_id", F.lit(1).alias("bad"))
    first = hit.unionByName(lost).unionByName(wide).agg(F.min("walk_id").alias("stop"))
    return best.select("walk_id").crossJoin(F.broadcast(first)).where("stop IS NULL OR walk_id < stop").select("walk_id")


def cover_rounds(g: Graph, policy: WalkPolicy, walks: int = 16, mode: str = "rounds", max_rounds: int = 10_000, parts: DataFrame | None = None) -> DataFrame:
    """id, cluster_id by rounds of many walks over tables.

    mode 'rounds' takes every walk that no walk of better priority overlaps; 'prefix' takes the
    walks up to the first that could differ from the one-after-another order, so it gives
    that order's clusters (P1 has to be max_degree). parts: the graph's components, if known.
    """
    if mode not in ("rounds", "prefix") or (mode == "prefix" and policy.start != "max_degree"):
        raise ValueError("mode is rounds, or prefix with starts of maximum degree")
    spark = g.edges.sparkSession
    arcs = written(g.arcs().select("src", "dst"), "arcs")
    left = written(g.nodes.select("id"), "left")
    parts = None if policy.volume_scope == "graph" else written(components(g), "parts") if parts is None else parts
    done = None
    for _ in range(max_rounds):
        deg = arc_degrees(arcs)
        isolated = left.join(deg, "id", "left_anti").select("id", F.col("id").alias("cluster_id"))
        lonely = written(isolated, "clusters")
        done = lonely if done is None else done.unionByName(lonely)
        order = [F.desc("deg") if policy.start == "max_degree" else F.asc("deg"), F.asc("id")]
        ids = [r.id for r in deg.orderBy(*order).limit(walks).collect()]  # at most `walks` rows
        if not ids:
            break
        starts = spark.createDataFrame(pa.table({"walk_id": pa.array(range(len(ids)), pa.int64()), "id": pa.array(ids, pa.int64())}))
        best, members, _, last = adaptive_walks(arcs, starts, policy, parts)
        if mode == "prefix":
            ok = _prefix_accepted(arcs, best, members, last, starts, policy, parts)
        else:
            first = members.groupBy("id").agg(F.min("walk_id").alias("first"))
            ok = best.select("walk_id").join(members.join(first, "id").where("first < walk_id").select("walk_id").distinct(), "walk_id", "left_anti")
        taken = written(members.join(ok, "walk_id", "left_semi").withColumn("cluster_id", F.min("id").over(Window.partitionBy("walk_id"))).select("id", "cluster_id"), "clusters")
        done = done.unionByName(taken)
        gone = taken.select("id")
        new_arcs = written(arcs.join(gone.withColumnRenamed("id", "src"), "src", "left_anti").join(gone.withColumnRenamed("id", "dst"), "dst", "left_anti").select("src", "dst"), "arcs")
        new_left = written(left.join(lonely, "id", "left_anti").join(gone, "id", "left_anti"), "left")
        drop_written(arcs)
        drop_written(left)
        arcs, left = new_arcs, new_left
    return written(done, "cover")


def cover_graph(g: Graph, policy: WalkPolicy, mode: str = "sequential", walks: int = 16, parts: DataFrame | None = None) -> DataFrame:
    """id, cluster_id: hubs first (P9), then the cover, then compaction (P8). cluster_id is the least member.

    parts: the graph's components, if known.
    """
    hubs = None
    rest = g
    if policy.cocitation is not None:
        if g.directed is None:
            raise ValueError("co-citation needs the directed links")
        hubs = written(cocitation_clusters(g.directed, *policy.cocitation, policy.max_cluster_size), "hubs")
        rest = remainder(g, hubs)
        rest, parts = Graph(written(rest.nodes, "nodes"), written(rest.edges, "edges")), None
    c = cover_components(rest, policy, parts).select("id", "cluster_id") if mode == "sequential" else cover_rounds(rest, policy, walks, mode, parts=parts)
    if hubs is not None:
        c = c.unionByName(hubs)
    if policy.compaction == "naive_tiny":
        c = written(c, "cover")
        c = compact_tiny(g, c, policy.max_cluster_size, policy.tiny_max, tiny_shards(c))
    elif policy.compaction == "adjacent":
        c = compact_adjacent(g, written(c, "cover"), policy.max_cluster_size)
    return c
