"""Random walks: sampled paths and the distribution of many walks at once, in whole units."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from walkcluster.operators.measures import arc_degrees

TOTAL = 1 << 62


def initial_state(starts: DataFrame) -> DataFrame:
    """walk_id, id, mass from rows of walk_id, id: a walk's mass is shared by its rows."""
    n = F.count(F.lit(1)).over(Window.partitionBy("walk_id"))
    return starts.select("walk_id", "id", F.expr("4611686018427387904L").alias("t"), n.alias("n")).select("walk_id", "id", F.expr("t div n").alias("mass"))


def with_positions(arcs: DataFrame) -> DataFrame:
    """Arcs with the place of dst among the neighbours of src, for walks that leave nothing at home."""
    return arcs.withColumn("pos", F.row_number().over(Window.partitionBy("src").orderBy("dst")) - 1)


def step(state: DataFrame, arcs: DataFrame, deg: DataFrame, spread: tuple[int, int] = (1, 2), epsilon: int = 0, frozen: DataFrame | None = None) -> DataFrame:
    """One step of every walk: p/q of a node's mass goes to its neighbours in equal whole shares.

    What does not divide stays at home, or with p = q goes one unit each to the first neighbours.
    epsilon: smaller masses become none. frozen (walk_id, id): the only targets allowed.
    """
    p, q = spread
    if frozen is not None:
        allowed = state.select("walk_id", F.col("id").alias("src"), "mass").join(arcs.select("src", "dst"), "src").join(frozen.select("walk_id", F.col("id").alias("dst")), ["walk_id", "dst"], "left_semi")
        own = allowed.groupBy("walk_id", "src").agg(F.count(F.lit(1)).alias("deg"))
        rows = state.join(own.withColumnRenamed("src", "id"), ["walk_id", "id"], "left")
        share = f"CASE WHEN deg > 0 THEN (mass div {q}) * {p} div deg ELSE 0L END"
        sent = allowed.join(own, ["walk_id", "src"]).select("walk_id", F.col("dst").alias("id"), F.expr(share).alias("mass"))
        home = rows.select("walk_id", "id", F.expr(f"mass - ({share}) * coalesce(deg, 0)").alias("mass"))
    else:
        rows = state.join(deg, "id", "left").select("walk_id", "id", "mass", F.coalesce("deg", F.lit(0)).alias("deg"), F.expr(f"CASE WHEN deg > 0 THEN (mass div {q}) * {p} div deg ELSE 0L END").alias("share"))
        out = rows.where("deg > 0").select("walk_id", F.col("id").alias("src"), "mass", "deg", "share")
        if p == q:
            sent = out.join(with_positions(arcs), "src").select("walk_id", F.col("dst").alias("id"), F.expr("share + CASE WHEN pos < mass - share * deg THEN 1 ELSE 0 END").alias("mass"))
            home = rows.where("deg = 0").select("walk_id", "id", "mass")
        else:
            sent = out.join(arcs.select("src", "dst"), "src").select("walk_id", F.col("dst").alias("id"), F.col("share").alias("mass"))
            home = rows.select("walk_id", "id", (F.col("mass") - F.col("share") * F.col("deg")).alias("mass"))
    new = home.unionByName(sent).groupBy("walk_id", "id").agg(F.sum("mass").alias("mass"))
    return new.where(F.col("mass") >= max(1, epsilon))


def owned_arcs(arcs: DataFrame, deg: DataFrame) -> DataFrame:
    """src, dst, out: an arc belongs to its end of fewer arcs, then of the lesser id; out: that is src.

    No node owns many arcs, however many it has, so a hub among a walk's nodes does not spread its whole neighbourhood.
    """
    ends = [deg.select(F.col("id").alias(c), F.col("deg").alias(f"d_{c}")) for c in ("src", "dst")]
    rows = arcs.select("src", "dst").join(ends[0], "src", "left").join(ends[1], "dst", "left")
    a, b = (F.coalesce(f"d_{c}", F.lit(0)) for c in ("src", "dst"))
    return rows.select("src", "dst", ((a < b) | ((a == b) & (F.col("src") <= F.col("dst")))).alias("out"))


def pruned_step(state: DataFrame, arcs: DataFrame, deg: DataFrame, owned: DataFrame, spread: tuple[int, int], epsilon: int) -> DataFrame:
    """step under truncation, without rows for what would be truncated; for written states, as it reads state several times.

    A walk's light nodes are those of the least shares that together stay below epsilon. A node that gets mass from light ones only
    and held none is truncated, so light nodes send only to nodes that held mass or that others send to. owned: owned_arcs.
    """
    p, q = spread
    if p == q:
        raise ValueError("a step that leaves nothing at home is not pruned")
    rows = state.join(deg, "id", "left").select("walk_id", "id", "mass", F.coalesce("deg", F.lit(0)).alias("deg"), F.expr(f"CASE WHEN deg > 0 THEN (mass div {q}) * {p} div deg ELSE 0L END").alias("share"))
    home = rows.select("walk_id", "id", (F.col("mass") - F.col("share") * F.col("deg")).alias("mass"))
    least = Window.partitionBy("walk_id").orderBy("share", "id").rowsBetween(Window.unboundedPreceding, 0)
    out = rows.where("share > 0").withColumn("heavy", F.sum("share").over(least) >= epsilon)
    sent = out.where("heavy").select("walk_id", F.col("id").alias("src"), "share").join(arcs.select("src", "dst"), "src").select("walk_id", F.col("dst").alias("id"), F.col("share").alias("mass"))
    light = out.where("NOT heavy").select("walk_id", F.col("id").alias("src"), "share")
    to = state.select("walk_id", F.col("id").alias("dst")).unionByName(sent.select("walk_id", F.col("id").alias("dst"))).distinct()
    mine = light.join(owned.where("out").select("src", "dst"), "src").join(to, ["walk_id", "dst"])
    theirs = to.join(owned.where("NOT out").select("src", "dst"), "dst").join(light, ["walk_id", "src"])
    small = mine.select("walk_id", "dst", "share").unionByName(theirs.select("walk_id", "dst", "share")).select("walk_id", F.col("dst").alias("id"), F.col("share").alias("mass"))
    new = home.unionByName(sent).unionByName(small).groupBy("walk_id", "id").agg(F.sum("mass").alias("mass"))
    return new.where(F.col("mass") >= max(1, epsilon))


def walk_distribution(arcs: DataFrame, starts: DataFrame, k: int, spread: tuple[int, int] = (1, 1), epsilon: int = 0, deg: DataFrame | None = None) -> DataFrame:
    """State after k steps of the walks that begin at starts (walk_id, id)."""
    deg = arc_degrees(arcs) if deg is None else deg
    state = initial_state(starts)
    for _ in range(k):
        state = step(state, arcs, deg, spread, epsilon)
    return state


def weighted_distribution(arcs: DataFrame, starts: DataFrame, k: int, lazy: float = 0.5) -> DataFrame:
    """State (mass double) of walks whose shares follow arc weights; arcs may be directed, dead ends keep their mass."""
    out = arcs.groupBy("src").agg(F.sum("weight").alias("total"))
    state = starts.select("walk_id", "id", F.lit(1.0).alias("mass"))
    for _ in range(k):
        rows = state.join(out, F.col("id") == F.col("src"), "left")
        home = rows.select("walk_id", "id", F.when(F.col("total").isNull(), F.col("mass")).otherwise(F.col("mass") * lazy).alias("mass"))
        sent = rows.where("total IS NOT NULL").select("walk_id", "src", (F.col("mass") * (1 - lazy) / F.col("total")).alias("unit")).join(arcs.select("src", "dst", "weight"), "src").select("walk_id", F.col("dst").alias("id"), (F.col("unit") * F.col("weight")).alias("mass"))
        state = home.unionByName(sent).groupBy("walk_id", "id").agg(F.sum("mass").alias("mass")).where("mass > 0")
    return state


def rank_active(state: DataFrame, deg: DataFrame, by: str = "per_degree") -> DataFrame:
    """State with its rank by mass, or by mass per degree."""
    rows = state.join(deg, "id", "left").withColumn("deg", F.coalesce("deg", F.lit(0)))
    rows = rows.withColumn("score", F.col("mass") if by == "mass" else F.expr("mass div greatest(deg, 1)"))
    return rows.withColumn("rank", F.row_number().over(Window.partitionBy("walk_id").orderBy(F.desc("score"), "id")))


def top_k_cluster(state: DataFrame, deg: DataFrame, k: int) -> DataFrame:
    """walk_id, id of the k first nodes, the choice that needs a k in advance."""
    return rank_active(state, deg).where(F.col("rank") <= k).select("walk_id", "id")


def sample_walks(arcs: DataFrame, starts: DataFrame, k: int, n_walks: int, seed: int = 1, stay: float = 0.0) -> DataFrame:
    """walk_id, step, id of n_walks walks of k steps from each start (id); drawn by hashes, so repeatable."""
    near = arcs.groupBy(F.col("src").alias("id")).agg(F.sort_array(F.collect_list("dst")).alias("near"))
    walks = starts.select("id").withColumn("w", F.explode(F.sequence(F.lit(0), F.lit(n_walks - 1)))).select(F.xxhash64("id", "w").alias("walk_id"), "id")
    path = walks.select("walk_id", F.lit(0).alias("step"), "id")
    at = walks
    for s in range(1, k + 1):
        draw, wait = F.xxhash64("walk_id", F.lit(s), F.lit(seed)), F.pmod(F.xxhash64(F.lit(seed), F.lit(-s), "walk_id"), F.lit(1_000_000)) < int(stay * 1_000_000)
        at = at.join(near, "id", "left").select("walk_id", F.when(F.col("near").isNull() | wait, F.col("id")).otherwise(F.get("near", F.pmod(draw, F.size("near")).cast("int"))).alias("id"))
        path = path.unionByName(at.select("walk_id", F.lit(s).alias("step"), "id"))
    return path


def visit_frequency(walks: DataFrame, step_no: int) -> DataFrame:
    """id, share of walks that are there at a step."""
    here = walks.where(F.col("step") == step_no)
    return here.groupBy("id").agg(F.count(F.lit(1)).alias("n")).crossJoin(F.broadcast(here.agg(F.count(F.lit(1)).alias("all")))).select("id", (F.col("n") / F.col("all")).alias("share"))
