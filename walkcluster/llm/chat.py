"""Collapse of logged conversation snapshots to maximal conversations, and their rendering.

Logs hold a conversation again and again as it grows. A rolling hash names every prefix of
turns; a conversation whose whole is a proper prefix of another one's turns is dropped by an
anti-join, and of equal conversations the one with the smallest id stays. Equal
conversations are combined, map tasks first, before the anti-join, so a very common one is a
single row there. Turns are compared by role and text; what stays is rendered with role headers.

Defined cases: null roles and texts count as empty; a row with a null conv_id is a conversation of
one turn with the id null, which loses ties; turns are in the order of turn, role, text
(nulls first), so repeated and null turn numbers have a fixed order; an empty table gives an
empty result; other columns are ignored. A conversation is one record of the output, so its
turns are gathered in one row.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def conversations_of(turns: DataFrame) -> DataFrame:
    """conv_id, turns (array of role, text), prefixes (rolling hash after each turn)."""
    rows = turns.select("conv_id", F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text")).alias("t"))
    held = rows.where("conv_id IS NOT NULL").groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("t"))
    held = held.union(rows.where("conv_id IS NULL").select("conv_id", F.array("t")))
    digest = lambda last, x: F.sha2(F.concat_ws("\x1f", last, F.length(x["role"]).cast("string"), x["role"], x["text"]), 256)
    rolled = F.aggregate("t", F.struct(F.lit("").alias("last"), F.array().cast("array<string>").alias("all")), lambda a, x: F.struct(digest(a["last"], x).alias("last"), F.concat(a["all"], F.array(digest(a["last"], x))).alias("all")))
    return held.select("conv_id", F.transform("t", lambda x: F.struct(x["role"], x["text"])).alias("turns"), rolled["all"].alias("prefixes"))


def maximal(convs: DataFrame) -> DataFrame:
    """conv_id, turns, copies of the conversations that are no proper prefix of another."""
    whole = convs.groupBy(F.element_at("prefixes", -1).alias("whole")).agg(F.min("conv_id").alias("conv_id"), F.first("turns").alias("turns"), F.count(F.lit(1)).alias("copies"))
    inner = convs.where(F.size("prefixes") > 1).select(F.explode(F.slice("prefixes", F.lit(1), F.size("prefixes") - 1)).alias("whole")).distinct()
    return whole.join(inner, "whole", "left_anti").select("conv_id", "turns", "copies")


def render(turns):
    """Turns as text: a role header, the turn, a blank line."""
    return F.array_join(F.transform(turns, lambda x: F.concat(F.lit("<|"), x["role"], F.lit("|>\n"), x["text"])), "\n\n")


def collapsed(turns: DataFrame) -> DataFrame:
    """conv_id, n_turns, copies, rendered of maximal conversations."""
    return maximal(conversations_of(turns)).select("conv_id", F.size("turns").cast("long").alias("n_turns"), "copies", render(F.col("turns")).alias("rendered"))


SQL = """
    WITH c AS (SELECT conv_id, list(struct_pack(r := coalesce(role, ''), t := coalesce(text, '')) ORDER BY turn NULLS FIRST, coalesce(role, ''), coalesce(text, '')) AS turns
               FROM conversations WHERE conv_id IS NOT NULL GROUP BY conv_id
               UNION ALL SELECT conv_id, [struct_pack(r := coalesce(role, ''), t := coalesce(text, ''))] FROM conversations WHERE conv_id IS NULL),
    w AS (SELECT turns, min(conv_id) AS conv_id, count(*) AS copies FROM c GROUP BY turns),
    p AS (SELECT DISTINCT turns[1:k] AS turns FROM (SELECT turns, unnest(range(1, len(turns))) AS k FROM c))
    SELECT conv_id, len(turns) AS n_turns, copies,
           array_to_string(list_transform(turns, lambda x: '<|' || x.r || '|>' || chr(10) || x.t), chr(10) || chr(10)) AS rendered
    FROM w WHERE NOT EXISTS (SELECT 1 FROM p WHERE p.turns = w.turns)
"""
