"""Joins that Spark lacks or that need help: salted, interval, as-of."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def salted_join(big: DataFrame, small: DataFrame, key: str, salts: int, how: str = "inner") -> DataFrame:
    """An equi-join on key whose hot keys on the big side spread over salts; the small side is repeated per salt."""
    dealt = big.withColumn("__salt", F.pmod(F.xxhash64(*big.columns), F.lit(salts)).cast("int"))
    copies = small.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return dealt.join(copies, [key, "__salt"], how).drop("__salt")


def interval_join(left: DataFrame, right: DataFrame, key: str, start: str, at: str, seconds: int) -> DataFrame:
    """Pairs with equal keys and start <= at < start + seconds, by time buckets of that width."""
    bucket = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / (seconds * 1_000_000))
    a = left.withColumn("__b", F.explode(F.array(bucket(start), bucket(start) + 1)))
    b = right.withColumn("__b", bucket(at))
    end = F.col(start) + F.expr(f"INTERVAL {seconds} SECONDS")
    return a.join(b, [key, "__b"]).where((F.col(at) >= F.col(start)) & (F.col(at) < end)).drop("__b")


def asof_join(left: DataFrame, right: DataFrame, key: str, at: str, take: list[str]) -> DataFrame:
    """Each left row with the latest right row of its key that is not later; one shuffle of both sides."""
    a = left.select("*", *[F.lit(None).cast(right.schema[c].dataType).alias(c) for c in take], F.lit(1).alias("__side"))
    b = right.select(key, at, *take).select(*[F.col(c) if c in (key, at, *take) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns], *take, F.lit(0).alias("__side"))
    w = Window.partitionBy(key).orderBy(at, "__side").rowsBetween(Window.unboundedPreceding, 0)
    found = F.last(F.when(F.col("__side") == 0, F.struct(*take)), ignorenulls=True).over(w)
    rows = a.unionByName(b).withColumn("__found", found).where("__side = 1")
    return rows.select(*left.columns, *[F.col(f"__found.{c}").alias(c) for c in take])
