"""Exact deduplication that stays even when one text makes up a large share of all rows.

Copies are combined in the map task first (Spark's partial aggregate), then by (digest, salt)
and last by digest over the salts' winners. Each of these steps groups by the whole text
beside its digest, so texts are equal only when all their characters are. Membership travels
the other way on (digest, salt) alone, so a hot text is spread over all salts both ways.

Defined cases: a null text counts as empty; a null id is larger than none, so it stays only
where all copies have null ids; of repeated rows with the same id and text exactly one is
kept; an empty table gives an empty result; other columns are ignored, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from walkcluster.llm._base import partitions


def _with_winners(docs: DataFrame, id_col: str, text_col: str, salts: int | None, carried: list) -> DataFrame:
    """id, digest, keep_id, group_size, kept and the carried columns of every row."""
    salts = salts or partitions(docs.sparkSession)
    content = F.coalesce(F.col(text_col), F.lit(""))
    keys = [F.col(id_col).alias("__id"), F.unhex(F.sha2(content, 256)).alias("digest"), F.pmod(F.xxhash64(id_col), F.lit(salts)).cast("int").alias("salt")]
    rows = docs.select(*keys, content.alias("content"))
    salted = rows.groupBy("digest", "salt", "content").agg(F.max("__id").alias("best"), F.count(F.lit(1)).alias("n"))
    merged = salted.repartition("digest").groupBy("digest", "content").agg(F.max("best").alias("best"), F.sum("n").alias("n"))
    winners = merged.groupBy("digest").agg(F.max("best").alias("keep_id"), F.max("n").alias("group_size"), F.count(F.lit(1)).alias("texts"))
    winners = winners.withColumn("group_size", F.when(F.col("texts") > 1, F.raise_error(F.lit("two texts share a SHA-256 digest")).cast("long")).otherwise(F.col("group_size"))).drop("texts")
    routed = rows.select("digest", "salt").distinct().join(winners, "digest")
    member = docs.select(*keys, *carried).join(routed, ["digest", "salt"])
    copy_no = F.row_number().over(Window.partitionBy("digest", "salt", "__id").orderBy(F.lit(1)))
    return member.withColumn("kept", F.col("__id").eqNullSafe(F.col("keep_id")) & (copy_no == 1))


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", salts: int | None = None) -> DataFrame:
    """One row per input row: doc_id, keep_id, group_size, kept, text_sha256.

    salts: parts into which a digest's rows are dealt, spark.sql.shuffle.partitions if None.
    """
    all_rows = _with_winners(docs, id_col, text_col, salts, [])
    return all_rows.select(F.col("__id").alias("doc_id"), "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256"))


def drop_exact_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", salts: int | None = None) -> DataFrame:
    """The rows of docs that exact_groups keeps, with all their columns."""
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__row")
    return _with_winners(docs, id_col, text_col, salts, [whole]).where("kept").select("__row.*")
