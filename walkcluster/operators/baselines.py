"""The clusterers to compare with."""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from walkcluster.kernels import local
from walkcluster.model import Graph
from walkcluster.operators.measures import arc_degrees, components, remainder
from walkcluster.operators.sweep import sweep_profile
from walkcluster.operators.walk import initial_state, rank_active, step
from walkcluster.session import drop_written, ship, written


# Threshold walk and what is built from it


def threshold_walk(arcs: DataFrame, starts: DataFrame, theta: float, t0: int, epsilon: int, vol_lo: int = 0, vol_hi: int = 1 << 60, max_size: int = 1 << 30) -> DataFrame:
    """walk_id, step, id: the first prefix of a truncated half-lazy walk that is good enough, tested after every step.

    Starts with several rows of a walk are a seed set (grow_seed_set). Walks that find nothing
    within t0 steps have no rows.
    """
    deg, total = arc_degrees(arcs), arcs.agg(F.count(F.lit(1)).alias("total"))
    state, found = initial_state(starts), None
    for s in range(1, t0 + 1):
        state = step(state, arcs, deg, (1, 2), epsilon)
        good = sweep_profile(state, arcs, deg, max_size, total).where((F.col("phi") <= theta) & F.col("vol").between(vol_lo, vol_hi))
        first = good.groupBy("walk_id").agg(F.min("j").alias("best_j"))
        who = rank_active(state, deg).join(first, "walk_id").where("rank <= best_j").select("walk_id", F.lit(s).alias("step"), "id")
        found = who if found is None else found.unionByName(who)
    earliest = found.groupBy("walk_id").agg(F.min("step").alias("step"))
    return found.join(earliest, ["walk_id", "step"], "left_semi")


def published_bounds(theta: float, edges: int, b: int = 1) -> tuple[int, float, float]:
    """Step limit, truncation share and least volume for a target conductance.

    From the public literature on truncated-walk partitioning: walks of order
    log(m)^2 / theta^2 steps, truncated at theta / (log(m) * t0 * 2^b) of the mass per degree,
    for sets of volume between 2^(b-1) and 2^b.
    """
    log_m = max(1.0, np.log2(max(edges, 2)))
    t0 = int(np.ceil(log_m**2 / theta**2))
    return t0, float(theta / (log_m * t0 * 2**b)), float(2 ** (b - 1))


def grow_seed_set(arcs: DataFrame, seeds: DataFrame, theta: float, t0: int, epsilon: int, **limits) -> DataFrame:
    """threshold_walk from seed sets (rows of walk_id, id) whose mass starts in equal parts."""
    return threshold_walk(arcs, seeds, theta, t0, epsilon, **limits)


def threshold_partition(g: Graph, theta: float, fraction: float, rounds: int, t0: int = 12, seed: int = 1) -> DataFrame:
    """id, cluster_id top-down: take clusters off a part until their volume is a fraction of it, split, repeat on all parts.

    Nodes with the same neighbours are tied together in a sweep, so a start fails if such a twin has failed since the
    last cluster was taken off; it is not walked from again.
    """
    ship(g.edges.sparkSession)
    parts = written(components(g).select("id", F.col("component").alias("part")), "parts")
    for r in range(rounds):
        a, b = parts.select(F.col("id").alias("src"), F.col("part").alias("pa")), parts.select(F.col("id").alias("dst"), F.col("part").alias("pb"))
        inside = g.edges.select("src", "dst").join(a, "src").join(b, "dst").where("pa = pb").select(F.col("pa").alias("part"), "src", "dst")

        number = r

        def split(table: pa.Table) -> pa.Table:
            src, dst = table.column("src").to_numpy(), table.column("dst").to_numpy()
            one = local.LocalGraph(np.concatenate([src, dst]), src, dst)
            order = np.random.default_rng(seed + number).permutation(len(one.ids))
            merged = local.threshold_taken(one, order, theta, fraction, t0, 1 << 40)
            names = np.where(merged, one.ids[merged].min() if merged.any() else 0, one.ids[~merged].min() if not merged.all() else 0)
            return pa.table({"id": one.ids, "part": names})

        done = inside.groupBy("part").applyInArrow(split, "id long, part long")
        new = written(parts.join(done.withColumnRenamed("part", "new"), "id", "left").select("id", F.coalesce("new", "id").alias("part")), "parts")
        drop_written(parts)
        parts = new
    return parts.select("id", F.col("part").alias("cluster_id"))


# Breadth-first search by edge weight


def weighted_bfs_clusters(g: Graph, s: int, prefer: str = "light", start_order: str = "id", parts: DataFrame | None = None) -> DataFrame:
    """id, cluster_id: searches of at most s nodes, lightest (or heaviest) edges first, one after another per component."""
    ship(g.edges.sparkSession)
    parts = components(g) if parts is None else parts
    rows = g.edges.select("src", "dst", "weight").join(parts.select(F.col("id").alias("src"), "component"), "src")

    def run(table: pa.Table) -> pa.Table:
        src, dst, w = (table.column(c).to_numpy() for c in ("src", "dst", "weight"))
        one = local.LocalGraph(np.concatenate([src, dst]), src, dst, w)
        number = local.weighted_bfs(one, s, prefer, start_order)
        first = np.full(number.max() + 1, np.iinfo(np.int64).max)
        np.minimum.at(first, number, one.ids)
        return pa.table({"id": one.ids, "cluster_id": first[number]})

    done = rows.groupBy("component").applyInArrow(run, "id long, cluster_id long")
    ends = g.edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    return done.unionByName(g.nodes.select("id").join(ends, "id", "left_anti").select("id", F.col("id").alias("cluster_id")))


def weighted_bfs_rounds(g: Graph, s: int, prefer: str = "light", parts: DataFrame | None = None) -> DataFrame:
    """id, cluster_id: searches of at most s nodes, all at once over tables, for components that no task can hold.

    A phase gives every component of what is left that has at most s nodes to one cluster, as a search
    would, and starts searches in the others: at about one node in s, by a hash, and at each
    component's least node. Searches grow by levels. A node that several reach goes over its lightest
    (or heaviest) edge, then to the least cluster; a search that reaches more nodes than it has
    room for takes them in the same order. A phase ends when no search grows. Every phase
    settles at least the least node of each component that is left, and about as many nodes as searches have room for.
    """
    if prefer not in ("light", "heavy"):
        raise ValueError("prefer is light or heavy")
    first = F.col("weight") if prefer == "light" else -F.col("weight")
    arcs = written(g.arcs(), "arcs")
    free = written(g.nodes.select("id"), "free")
    done = None
    phase = 0
    while True:
        rest = remainder(g, done.select("id")) if done is not None else g
        parts = components(Graph(rest.nodes, rest.edges)) if parts is None else parts
        sizes = parts.groupBy("component").agg(F.count(F.lit(1)).alias("n"))
        known = written(parts.select("id", "component").join(sizes, "component"), "parts")
        small = written(known.where(F.col("n") <= s).select("id", F.col("component").alias("cluster_id")), "clusters")
        done = small if done is None else done.unionByName(small)
        big = known.where(F.col("n") > s)
        newest = written(big.where((F.col("id") == F.col("component")) | (F.pmod(F.xxhash64("id", F.lit(phase)), F.lit(s)) == 0)).select("id", F.col("id").alias("cluster_id")), "starts")
        if not newest.limit(1).count():
            return written(done, "bfs")
        free = written(big.select("id").join(newest, "id", "left_anti"), "free")
        room = newest.select("cluster_id", F.lit(s - 1).alias("room"))
        done = done.unionByName(newest)
        while True:
            offers = newest.join(room.where("room > 0"), "cluster_id").join(arcs.withColumnRenamed("src", "id"), "id").select(F.col("dst").alias("id"), "cluster_id", "room", first.alias("rank"))
            best = offers.join(free, "id", "left_semi").groupBy("id").agg(F.min(F.struct("rank", "cluster_id", "room")).alias("o")).select("id", "o.*")
            place = F.row_number().over(Window.partitionBy("cluster_id").orderBy("rank", "id"))
            grown = written(best.withColumn("place", place).where(f"place <= {s}").where("place <= room").select("id", "cluster_id"), "grown")
            if not grown.limit(1).count():
                break
            done = done.unionByName(grown)
            left, used = written(free.join(grown, "id", "left_anti"), "free"), grown.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("used"))
            room = written(room.join(used, "cluster_id").select("cluster_id", (F.col("room") - F.col("used")).cast("int").alias("room")), "room")
            drop_written(free)
            free, newest = left, grown
        done = written(done.join(done.groupBy("cluster_id").agg(F.min("id").alias("name")), "cluster_id").select("id", F.col("name").alias("cluster_id")), "clusters")
        parts, phase = None, phase + 1


# Multilevel k-way partitioning


def _heaviest(edges: DataFrame, sizes: DataFrame, cap: int) -> DataFrame:
    """x, y, sx: every node with the other end of its heaviest edge, of those that fit with it into cap."""
    both = edges.select(F.col("src").alias("x"), F.col("dst").alias("y"), "weight").unionByName(edges.select(F.col("dst").alias("x"), F.col("src").alias("y"), "weight"))
    fits = both.join(sizes.select(F.col("id").alias("x"), F.col("size").alias("sx")), "x").join(sizes.select(F.col("id").alias("y"), F.col("size").alias("sy")), "y").where(F.col("sx") + F.col("sy") <= cap)
    return fits.groupBy("x").agg(F.max_by("y", F.struct("weight", F.pmod(F.least("x", "y") * 31 + F.greatest("x", "y") * 17, F.lit(1009)), F.least("x", "y"), F.greatest("x", "y"))).alias("y"), F.first("sx").alias("sx"))


def _mutual(pick: DataFrame) -> DataFrame:
    l, r = pick.alias("l"), pick.alias("r")
    return l.join(r, (F.col("l.x") == F.col("r.y")) & (F.col("l.y") == F.col("r.x"))).where("l.x < l.y").select(F.col("l.x").alias("a"), F.col("l.y").alias("b"))


def heavy_edge_matching(edges: DataFrame, sizes: DataFrame, cap: int) -> DataFrame:
    """a < b of nodes that choose each other by their heaviest edge, if both together stay within cap."""
    return _mutual(_heaviest(edges, sizes, cap))


def sibling_matching(pick: DataFrame, pairs: DataFrame, cap: int) -> DataFrame:
    """a < b of unmatched nodes that chose the same neighbour, two by two in order of size, if both together stay within cap.

    Without these a hub's many neighbours join it one a level, and coarsening stalls on graphs of stars.
    """
    free = pick.join(pairs.select(F.explode(F.array("a", "b")).alias("x")), "x", "left_anti")
    place = F.row_number().over(Window.partitionBy("y").orderBy("sx", "x")) - 1
    two = free.withColumn("place", place).groupBy("y", F.floor(F.col("place") / 2).alias("two")).agg(F.min("x").alias("a"), F.max("x").alias("b"), F.sum("sx").alias("size"))
    return two.where((F.col("a") < F.col("b")) & (F.col("size") <= cap)).select("a", "b")


def contract(edges: DataFrame, sizes: DataFrame, pairs: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Edges, sizes and node map (id, up) after matched pairs become their smaller node."""
    up = sizes.select("id").join(pairs.select(F.col("b").alias("id"), "a"), "id", "left").select("id", F.coalesce("a", "id").alias("up"))
    return *contracted(edges, sizes, up), up


def contracted(edges: DataFrame, sizes: DataFrame, up: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Edges and sizes under a node map (id, up)."""
    a, b = up.select(F.col("id").alias("src"), F.col("up").alias("ua")), up.select(F.col("id").alias("dst"), F.col("up").alias("ub"))
    rows = edges.join(a, "src").join(b, "dst").where("ua <> ub")
    new = rows.groupBy(F.least("ua", "ub").alias("src"), F.greatest("ua", "ub").alias("dst")).agg(F.sum("weight").alias("weight"))
    return new, sizes.join(up, "id").groupBy("up").agg(F.sum("size").alias("size")).withColumnRenamed("up", "id")


def _grow_parts(ids: list[int], size: dict[int, int], near: dict[int, dict[int, float]], k: int, cap: float) -> dict[int, int]:
    """k parts on a small graph: grow each from the largest free node, heaviest link first."""
    part: dict[int, int] = {}
    goal = sum(size.values()) / k
    largest = iter(sorted(ids, key=lambda x: (-size[x], x)))
    for p in range(k):
        load, links = 0, {}
        heap: list[tuple[float, int]] = []
        nxt = next((x for x in largest if x not in part), None)
        while nxt is not None and (load == 0 or load + size[nxt] <= max(goal, 1)):
            part[nxt] = p
            load += size[nxt]
            links.pop(nxt, None)
            for y, w in near.get(nxt, {}).items():
                if y not in part:
                    links[y] = links.get(y, 0.0) + w
                    heapq.heappush(heap, (-links[y], y))
            while heap and links.get(heap[0][1]) != -heap[0][0]:  # in the part, or linked more by now
                heapq.heappop(heap)
            nxt = heap[0][1] if heap else None
    loads = [0] * k
    for x, p in part.items():
        loads[p] += size[x]
    least = [(load, p) for p, load in enumerate(loads)]
    heapq.heapify(least)
    for x in sorted((x for x in ids if x not in part), key=lambda x: (-size[x], x)):
        pull: dict[int, float] = {}
        for y, w in near.get(x, {}).items():
            if y in part:
                pull[part[y]] = pull.get(part[y], 0.0) + w
        fits = [p for p in pull if loads[p] + size[x] <= cap]
        while least[0][0] != loads[least[0][1]]:
            heapq.heappop(least)
        p = max(fits, key=lambda p: (pull[p], -p)) if fits else least[0][1]
        part[x] = p
        loads[p] += size[x]
        heapq.heappush(least, (loads[p], p))
    return part


def refine(edges: DataFrame, sizes: DataFrame, parts: DataFrame, max_weight: float, passes: int = 2) -> DataFrame:
    """id, part after moves of boundary nodes that lower the cut; odd and even passes move nodes of one hash colour only."""
    for p in range(passes):
        e = edges.select(F.col("src").alias("x"), F.col("dst").alias("y"), "weight").unionByName(edges.select(F.col("dst").alias("x"), F.col("src").alias("y"), "weight"))
        pull = e.join(parts.select(F.col("id").alias("y"), "part"), "y").groupBy("x", "part").agg(F.sum("weight").alias("w"))
        mine = parts.select(F.col("id").alias("x"), F.col("part").alias("own"))
        rows = pull.join(mine, "x")
        own = rows.where("part = own").select("x", F.col("w").alias("w_own"))
        best = rows.where("part <> own").groupBy("x", "own").agg(F.max_by(F.struct("part", "w"), F.struct("w", -F.col("part"))).alias("b"))
        gain = best.join(own, "x", "left").select("x", "own", F.col("b.part").alias("to"), (F.col("b.w") - F.coalesce("w_own", F.lit(0.0))).alias("gain")).where("gain > 0")
        gain = gain.join(sizes.withColumnRenamed("id", "x"), "x")
        loads = parts.join(sizes, "id").groupBy("part").agg(F.sum("size").alias("load"))
        # nodes that move at once must not be neighbours: a node moves only if it has the best gain around it
        rank = F.struct("gain", F.xxhash64("x", F.lit(p)), "x")
        near = e.select("x", "y").join(gain.select(F.col("x").alias("y"), rank.alias("other")), "y").groupBy("x").agg(F.max("other").alias("rival"))
        free = gain.withColumn("me", rank).join(near, "x", "left").where(F.col("rival").isNull() | (F.col("me") > F.col("rival")))
        room = Window.partitionBy("to").orderBy(F.desc("gain"), "x").rowsBetween(Window.unboundedPreceding, 0)
        moves = free.withColumn("added", F.sum("size").over(room)).join(loads.withColumnRenamed("part", "to"), "to", "left").where(F.coalesce("load", F.lit(0)) + F.col("added") <= max_weight).select(F.col("x").alias("id"), "to")
        parts = written(parts.join(moves, "id", "left").select("id", F.coalesce("to", "part").alias("part")), "parts")
    return parts


def _seed_parts(edges: DataFrame, sizes: DataFrame, k: int, cap: int) -> DataFrame:
    """id, part of _grow_parts on the coarsest graph, all of it in one task."""
    ship(sizes.sparkSession)
    rows = sizes.select(F.col("id").alias("src"), F.lit(None).cast("long").alias("dst"), F.col("size").cast("double").alias("weight")).unionByName(edges.select("src", "dst", "weight"))

    def run(table: pa.Table) -> pa.Table:
        size: dict[int, int] = {}
        near: dict[int, dict[int, float]] = {}
        for x, y, w in zip(*(table.column(c).to_pylist() for c in ("src", "dst", "weight"))):
            if y is None:
                size[x] = int(w)
            else:
                near.setdefault(x, {})[y] = w
                near.setdefault(y, {})[x] = w
        part = _grow_parts(sorted(size), size, near, k, cap)
        return pa.table({"id": pa.array(list(part), pa.int64()), "part": pa.array(list(part.values()), pa.int64())})

    return rows.withColumn("whole", F.lit(0)).groupBy("whole").applyInArrow(run, "id long, part long")


def multilevel_kway(g: Graph, k: int, imbalance: float = 1.1, coarse_to: int = 400, max_levels: int = 30) -> DataFrame:
    """id, cluster_id of k parts: coarsen by matching over the heaviest edges, part the smallest graph, project back and refine.

    Parts grow by links on the coarsest graph, whatever its size; it has about max(coarse_to, 2k) nodes, more where
    nothing is left to match.
    """
    edges = written(g.edges.select("src", "dst", F.lit(1.0).alias("weight")), "edges")
    sizes = written(g.nodes.select("id", F.lit(1).cast("long").alias("size")), "sizes")
    n = sizes.count()
    k = max(1, min(k, n))
    cap = max(1, int(np.ceil(imbalance * n / k)))
    goal, levels = max(coarse_to, 2 * k), []
    small = n
    for _ in range(max_levels):
        if small <= goal:
            break
        pick = written(_heaviest(edges, sizes, max(2, cap // 2)), "pick")
        pairs = written(_mutual(pick), "pairs")
        pairs = written(pairs.unionByName(sibling_matching(pick, pairs, max(2, cap // 2))), "pairs")
        drop_written(pick)
        matched = pairs.count()
        if matched < 0.02 * small:
            break
        up = written(contract(edges, sizes, pairs)[2], "up")
        levels.append((edges, sizes, up))
        e2, s2 = contracted(edges, sizes, up)
        edges, sizes = written(e2, "edges"), written(s2, "sizes")
        small -= matched
    parts = refine(edges, sizes, written(_seed_parts(edges, sizes, k, cap), "parts"), cap)
    for e, s, up in reversed(levels):
        parts = refine(e, s, written(up.join(parts.withColumnRenamed("id", "up"), "up").select("id", "part"), "parts"), cap)
    names = parts.groupBy("part").agg(F.min("id").alias("cluster_id"))
    return parts.join(names, "part").select("id", "cluster_id")


# Flow clustering


def flow_matrix(g: Graph, weighted: bool = False) -> DataFrame:
    """col, row, val: column-stochastic adjacency with a loop at every node."""
    a = g.arcs().select(F.col("src").alias("col"), F.col("dst").alias("row"), (F.col("weight") if weighted else F.lit(1.0)).alias("val"))
    loops = g.nodes.select(F.col("id").alias("col"), F.col("id").alias("row"), F.lit(1.0).alias("val"))
    return _normalised(a.unionByName(loops))


def _normalised(m: DataFrame) -> DataFrame:
    sums = m.groupBy("col").agg(F.sum("val").alias("t"))
    return m.join(sums, "col").select("col", "row", (F.col("val") / F.col("t")).alias("val"))


def flow_step(m: DataFrame, inflation: float, prune: float) -> DataFrame:
    """Two steps of flow, then powers and pruning, columns adding up to 1 again."""
    first, second = m.select("col", F.col("row").alias("mid"), F.col("val").alias("v1")), m.select(F.col("col").alias("mid"), "row", F.col("val").alias("v2"))
    squared = first.join(second, "mid").groupBy("col", "row").agg(F.sum(F.col("v1") * F.col("v2")).alias("val"))
    raised = _normalised(squared.select("col", "row", F.pow("val", F.lit(inflation)).alias("val")))
    return _normalised(raised.where(F.col("val") >= prune))


def first_flow_step(m: DataFrame, inflation: float, prune: float, longest: int | None = None) -> DataFrame:
    """flow_step for columns of any length, without a row for every two ends of a hub; a written table.

    A hub is a column of more than longest entries (1 / prune if not given, as many as a pruned column can have). Flow over
    other nodes is spread out. Flow over hubs is added where that flow ends, and in rows that hubs alone could lift to
    the share that stays: such a row has an entry in a hub that is left when those of least bounds are
    taken off as long as their bounds add up to less. The sum of squares that shares are held against is of all rows;
    what hubs alone put into it comes from the products of their columns, two by two. Other powers than 2 have no such sum.
    """
    longest = int(np.ceil(1 / prune)) if longest is None else longest
    hubs = written(m.groupBy(F.col("col").alias("mid")).agg(F.count(F.lit(1)).alias("n"), F.max("val").alias("most")).where(F.col("n") > longest).select("mid", "most"), "hubs")
    if inflation != 2.0 or not hubs.limit(1).count():
        return written(flow_step(m, inflation, prune), "flow")
    enters, leaves = m.select("col", F.col("row").alias("mid"), F.col("val").alias("x")), m.select(F.col("col").alias("mid"), "row", F.col("val").alias("h"))
    x, h = written(enters.join(hubs, "mid"), "enters"), written(leaves.join(hubs.select("mid"), "mid", "left_semi"), "leaves")
    u = written(enters.join(hubs, "mid", "left_anti").join(leaves, "mid").groupBy("col", "row").agg(F.sum(F.col("x") * F.col("h")).alias("u")), "spread")

    def over_hubs(places: DataFrame) -> DataFrame:
        """col, row, v: flow over hubs into some places (col, row)."""
        return places.join(h, "row").join(x, ["col", "mid"]).groupBy("col", "row").agg(F.sum(F.col("x") * F.col("h")).alias("v"))

    ends = written(u.join(over_hubs(u.select("col", "row")), ["col", "row"], "left").select("col", "row", "u", F.coalesce("v", F.lit(0.0)).alias("v")), "ends")
    two = lambda t, on, name: t.select(on, F.col("mid").alias("i"), F.col(name).alias("a")).join(t.select(on, F.col("mid").alias("j"), F.col(name).alias("b")), on).where("i <= j")
    products = written(two(h, "row", "h").groupBy("i", "j").agg((F.sum(F.col("a") * F.col("b")) * F.when(F.col("i") < F.col("j"), 2.0).otherwise(1.0)).alias("p")), "products")
    parts = two(x, "col", "x").join(products, ["i", "j"]).select("col", (F.col("a") * F.col("b") * F.col("p")).alias("s"))
    parts = parts.unionByName(ends.select("col", (F.col("u") * (F.col("u") + 2 * F.col("v"))).alias("s")))
    totals = written(parts.groupBy("col").agg(F.sum("s").alias("s")), "totals")
    bound = F.col("x") * F.col("most")
    upto = F.sum("bound").over(Window.partitionBy("col").orderBy("bound", "mid").rowsBetween(Window.unboundedPreceding, 0))
    kept = x.withColumn("bound", bound).withColumn("upto", upto).join(totals, "col").where(F.col("upto") >= F.sqrt(F.col("s") * prune) * (1 - 1e-9))
    more = written(kept.select("col", "mid").join(h, "mid").select("col", "row").distinct().join(u, ["col", "row"], "left_anti"), "more")
    values = ends.select("col", "row", (F.col("u") + F.col("v")).alias("y")).unionByName(over_hubs(more).withColumnRenamed("v", "y"))
    shares = values.join(totals, "col").select("col", "row", (F.col("y") * F.col("y") / F.col("s")).alias("val"))
    out = written(_normalised(shares.where(F.col("val") >= prune)), "flow")
    for t in (hubs, x, h, u, ends, products, totals, more):
        drop_written(t)
    return out


def markov_flow_clusters(g: Graph, inflation: float = 2.0, prune: float = 1e-3, max_iter: int = 30, weighted: bool = False) -> tuple[DataFrame, DataFrame]:
    """id, cluster_id, and the last matrix. Nodes follow the attractor that holds most of their flow."""
    m = written(flow_matrix(g, weighted), "flow")
    for k in range(max_iter):
        new = written(flow_step(m, inflation, prune), "flow") if k else first_flow_step(m, inflation, prune)
        a, b = new.withColumnRenamed("val", "x"), m.withColumnRenamed("val", "y")
        moved = a.join(b, ["col", "row"], "full").agg(F.max(F.abs(F.coalesce("x", F.lit(0.0)) - F.coalesce("y", F.lit(0.0)))).alias("d")).first().d
        drop_written(m)
        m = new
        if moved is None or moved < 1e-6:
            break
    top = m.groupBy("col").agg(F.max_by("row", F.struct("val", -F.col("row"))).alias("attractor"))
    links = top.select(F.col("col").alias("src"), F.col("attractor").alias("dst"), F.lit(1.0).alias("weight"))
    from walkcluster.model import undirected

    parts = components(Graph(g.nodes, undirected(links)))
    return parts.select("id", F.col("component").alias("cluster_id")), m


# Controls


def hash_clusters(g: Graph, k: int) -> DataFrame:
    """id, cluster_id by id modulo k, named by the least member."""
    b = F.pmod("id", F.lit(k))
    rows = g.nodes.select("id", b.alias("b"))
    return rows.join(rows.groupBy("b").agg(F.min("id").alias("cluster_id")), "b").select("id", "cluster_id")


def schema_clusters(g: Graph) -> DataFrame:
    """id, cluster_id on a tuple graph: lines follow their order, orders their customer, everything else stays alone."""
    e = g.edges.select("src", "dst", "kind")
    order_customer = e.where("kind = 'orders-customer'").select(F.col("dst").alias("order"), F.col("src").alias("customer"))
    line_order = e.where("kind = 'lineitem-orders'").select(F.col("dst").alias("line"), F.col("src").alias("order"))
    lines = line_order.join(order_customer, "order").select(F.col("line").alias("id"), "customer")
    owned = order_customer.select(F.col("order").alias("id"), "customer").unionByName(lines)
    return g.nodes.select("id").join(owned, "id", "left").select("id", F.coalesce("customer", "id").alias("cluster_id"))
