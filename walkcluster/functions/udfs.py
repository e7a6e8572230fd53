"""Functions for SQL users: conductance, table functions, a grouped aggregate, a tokeniser."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from walkcluster.policy import apgp_terms


@F.udtf(returnType=T.StructType([T.StructField("i", T.IntegerType()), T.StructField("term", T.LongType())]))
class ApgpTerms:
    """Terms of the batch series up to the first over the limit."""

    def eval(self, a: float, d: float, r: float, limit: int):
        yield from enumerate(apgp_terms(float(a), float(d), float(r), int(limit)), 1)


@F.udtf(returnType=T.StructType([T.StructField("kind", T.StringType()), T.StructField("word", T.StringType())]))
class QueryWords:
    """The wanted kind (null for connection queries) and the keywords of a query text."""

    def eval(self, text: str):
        from walkcluster.operators.search import parse_query

        q = parse_query(0, text)
        for w in q.words:
            yield q.kind, w


@F.pandas_udf(T.DoubleType())
def weighted_phi(phi: pd.Series, vol: pd.Series) -> float:
    """Volume-weighted mean of conductance."""
    return float((phi * vol).sum() / vol.sum()) if vol.sum() else 0.0


@F.pandas_udf(T.ArrayType(T.StringType()))
def word_tokens(text: pd.Series) -> pd.Series:
    """Words of any script: runs of letters and digits, lower case."""
    return text.fillna("").str.lower().str.findall(r"[^\W_]+")


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL: conductance, apgp_terms, query_words."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION conductance(cut BIGINT, vol BIGINT, total BIGINT) RETURNS DOUBLE RETURN CASE WHEN cut = 0 THEN 0.0D ELSE cut / least(vol, total - vol) END")
    spark.udtf.register("apgp_terms", ApgpTerms)
    spark.udtf.register("query_words", QueryWords)
