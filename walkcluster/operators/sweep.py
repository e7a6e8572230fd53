"""The best prefix of ranked active nodes, for many walks in one plan."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from walkcluster.operators.measures import ratio
from walkcluster.operators.walk import rank_active


def _ranked(state: DataFrame, deg: DataFrame, s: int) -> DataFrame:
    return rank_active(state, deg).where(F.col("rank") <= s).select("walk_id", "id", "deg", F.col("rank").cast("long").alias("j"))


def _near(ranked: DataFrame, arcs: DataFrame) -> DataFrame:
    """walk_id, j, u, to: arcs of ranked nodes in the remainder."""
    return ranked.select("walk_id", "j", F.col("id").alias("u")).join(arcs.select(F.col("src").alias("u"), F.col("dst").alias("to")), "u")


def with_total(rows: DataFrame, total: DataFrame) -> DataFrame:
    """rows with the volume that a walk's cuts are held against."""
    return rows.join(F.broadcast(total), "walk_id") if "walk_id" in total.columns else rows.crossJoin(F.broadcast(total))


def _inner_by_owner(ranked: DataFrame, owned: DataFrame) -> DataFrame:
    """walk_id, j, jt of the arcs between ranked nodes, from src at j to dst at jt; each is found from its owner."""
    known = ranked.select("walk_id", F.col("id").alias("src"), "j"), ranked.select("walk_id", F.col("id").alias("dst"), F.col("j").alias("jt"))
    mine = known[0].join(owned.where("out").select("src", "dst"), "src").join(known[1], ["walk_id", "dst"])
    theirs = known[1].join(owned.where("NOT out").select("src", "dst"), "dst").join(known[0], ["walk_id", "src"])
    return mine.select("walk_id", "j", "jt").unionByName(theirs.select("walk_id", "j", "jt"))


def sweep_profile(state: DataFrame, arcs: DataFrame, deg: DataFrame, s: int, total: DataFrame, owned: DataFrame | None = None) -> DataFrame:
    """walk_id, j, id, size, cut, vol, phi of every prefix; total is a one-row table (total), or has a row for each walk (walk_id, total). An edge inside counts at its later end.

    owned: walk.owned_arcs, for graphs with hubs; the arcs of ranked hubs are then not all spread out.
    """
    ranked = _ranked(state, deg, s)
    if owned is None:
        later = ranked.select("walk_id", F.col("id").alias("to"), F.col("j").alias("jt"))
        both = _near(ranked, arcs).join(later, ["walk_id", "to"])
    else:
        both = _inner_by_owner(ranked, owned)
    inner = both.where("jt < j").groupBy("walk_id", "j").agg(F.count(F.lit(1)).alias("inner"))
    run = Window.partitionBy("walk_id").orderBy("j").rowsBetween(Window.unboundedPreceding, 0)
    rows = ranked.join(inner, ["walk_id", "j"], "left").withColumn("vol", F.sum("deg").over(run)).withColumn("in_sum", F.sum(F.coalesce("inner", F.lit(0))).over(run))
    rows = with_total(rows, total).withColumn("cut", F.col("vol") - 2 * F.col("in_sum"))
    return rows.select("walk_id", "j", "id", F.col("j").alias("size"), "cut", "vol", ratio(F.col("cut"), F.col("vol"), F.col("total")).alias("phi"))


def abandoned_spans(state: DataFrame, arcs: DataFrame, deg: DataFrame, s: int) -> DataFrame:
    """walk_id, id, deg, lo, hi: nodes that prefixes lo to hi - 1 would abandon (hi null: to the end)."""
    ranked = _ranked(state, deg, s)
    near = _near(ranked, arcs).groupBy("walk_id", F.col("to").alias("id")).agg(F.max("j").alias("lo"), F.count(F.lit(1)).alias("known"))
    left = near.join(deg, "id").where("known = deg").join(ranked.select("walk_id", "id", F.col("j").alias("hi")), ["walk_id", "id"], "left")
    return left.where("hi IS NULL OR hi > lo").select("walk_id", "id", "deg", "lo", "hi")


def aware_profile(state: DataFrame, arcs: DataFrame, deg: DataFrame, s: int, total: DataFrame) -> DataFrame:
    """sweep_profile with each prefix extended by the nodes it abandons, and usable (its size is within s)."""
    plain = sweep_profile(state, arcs, deg, s, total)
    spans = abandoned_spans(state, arcs, deg, s)
    begin = spans.select("walk_id", F.col("lo").alias("j"), F.lit(1).alias("n"), F.col("deg").alias("v"))
    stop = spans.where("hi IS NOT NULL").select("walk_id", F.col("hi").alias("j"), F.lit(-1).alias("n"), (-F.col("deg")).alias("v"))
    moves = begin.unionByName(stop).groupBy("walk_id", "j").agg(F.sum("n").alias("dn"), F.sum("v").alias("dv"))
    run = Window.partitionBy("walk_id").orderBy("j").rowsBetween(Window.unboundedPreceding, 0)
    rows = plain.join(moves, ["walk_id", "j"], "left").withColumn("an", F.sum(F.coalesce("dn", F.lit(0))).over(run)).withColumn("av", F.sum(F.coalesce("dv", F.lit(0))).over(run))
    rows = with_total(rows, total)
    cut, vol = F.col("cut") - F.col("av"), F.col("vol") + F.col("av")
    return rows.select("walk_id", "j", "id", (F.col("size") + F.col("an")).alias("size"), cut.alias("cut"), vol.alias("vol"), ratio(cut, vol, F.col("total")).alias("phi"), (F.col("size") + F.col("an") <= s).alias("usable"), F.col("cut").alias("plain_cut"), F.col("vol").alias("plain_vol"), F.col("phi").alias("plain_phi"))


def best_prefix(state: DataFrame, arcs: DataFrame, deg: DataFrame, s: int, total: DataFrame, abandoned: str = "aware", tie: str = "largest", least: int = 1, starts: DataFrame | None = None) -> DataFrame:
    """walk_id, j, size, cut, vol, phi, fallback of the best prefix of each walk.

    least: smaller prefixes count only where there is no larger one; starts (walk_id, id): nodes
    that a prefix has to reach. Where no prefix fits, the plain ones count (fallback).
    """
    if abandoned == "aware":
        rows = aware_profile(state, arcs, deg, s, total)
    else:
        rows = sweep_profile(state, arcs, deg, s, total).withColumns({"usable": F.lit(True), "plain_cut": F.col("cut"), "plain_vol": F.col("vol"), "plain_phi": F.col("phi")})
    walk = Window.partitionBy("walk_id")
    usable = F.col("usable") & (F.col("size") >= F.least(F.lit(least), F.max("j").over(walk)))
    if starts is not None:
        rows = rows.join(starts.select("walk_id", F.col("id").alias("start")), "walk_id", "left")
        usable &= F.col("j") >= F.coalesce(F.min(F.when(F.col("id") == F.col("start"), F.col("j"))).over(walk), F.lit(1 << 60))
    rows = rows.withColumn("usable", usable)
    rows = rows.withColumn("fallback", F.max(F.col("usable").cast("int")).over(walk) == 0).where("usable OR fallback")
    pick = lambda a, b: F.when(F.col("fallback"), F.col(a)).otherwise(F.col(b)).alias(b)
    rows = rows.select("walk_id", "j", F.when(F.col("fallback"), F.col("j")).otherwise(F.col("size")).alias("size"), pick("plain_cut", "cut"), pick("plain_vol", "vol"), pick("plain_phi", "phi"), "fallback")
    order = F.struct("phi", (-F.col("j") if tie == "largest" else F.col("j")).alias("t"))
    best = rows.groupBy("walk_id").agg(F.min_by(F.struct("j", "size", "cut", "vol", "phi", "fallback"), order).alias("b"))
    return best.select("walk_id", "b.*")


def best_prefix_cluster(state: DataFrame, arcs: DataFrame, deg: DataFrame, s: int, total: DataFrame, abandoned: str = "aware", tie: str = "largest", least: int = 1, starts: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """The best prefixes, and their members (walk_id, id)."""
    best = best_prefix(state, arcs, deg, s, total, abandoned, tie, least, starts)
    members = _ranked(state, deg, s).join(best.select("walk_id", F.col("j").alias("best_j")), "walk_id").where("j <= best_j").select("walk_id", "id")
    if abandoned == "aware":
        more = abandoned_spans(state, arcs, deg, s).join(best.where("NOT fallback").select("walk_id", "j"), "walk_id").where("lo <= j AND (hi IS NULL OR j < hi)").select("walk_id", "id")
        members = members.unionByName(more)
    return best, members
