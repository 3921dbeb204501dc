"""User functions: a similarity for reconciliation, a vote aggregate, and table functions for SQL."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.DoubleType())
def vector_cosine(a: pd.Series, b: pd.Series) -> pd.Series:
    """Cosine of embedding columns, for reconciling keys by vectors."""
    import numpy as np

    x, y = np.vstack(a.to_list()), np.vstack(b.to_list())
    return pd.Series((x * y).sum(1) / np.maximum(np.linalg.norm(x, axis=1) * np.linalg.norm(y, axis=1), 1e-12))


@F.pandas_udf(T.StringType())
def majority(values: pd.Series) -> str:
    """Most frequent value, ties to the smallest: the vote as an aggregate; groups should be pre-counted if large."""
    n = values.dropna().value_counts()
    return min(n[n == n.max()].index) if len(n) else None


@F.udtf(returnType=T.StructType([T.StructField("value", T.StringType()), T.StructField("start", T.IntegerType())]))
class FindPattern:
    """find_pattern(text, pattern): matches with their places, for lateral joins."""

    def eval(self, text: str, pattern: str):
        import re

        for m in re.finditer(pattern, text or ""):
            yield m[0], m.start()


def register(spark: SparkSession, index=None) -> None:
    """vector_cosine, majority_vote, find_pattern; with an index also the view keyword_postings for SQL joins."""
    spark.udf.register("vector_cosine", vector_cosine)
    spark.udf.register("majority_vote", majority)
    spark.udtf.register("find_pattern", FindPattern)
    if index is not None:
        index.postings.createOrReplaceTempView("keyword_postings")
        index.token_stats.createOrReplaceTempView("keyword_stats")
