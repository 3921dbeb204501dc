"""Verification of tuples: safe patterns, filled in and looked for in the collection."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpusql.operators import search as S


def instantiate(tuples: DataFrame, key: str, value: str, patterns, stem: str = "") -> DataFrame:
    """tuples with one row per pattern, phrase being the filled-in sentence; stem is cut off keys before."""
    name = F.regexp_replace(F.col(key), stem, "") if stem else F.col(key)
    forms = F.array(*[F.replace(F.replace(F.lit(p), F.lit("{key}"), name), F.lit("{value}"), F.col(value)) for p in patterns])
    return tuples.withColumn("phrase", F.explode(forms))


def verify(tuples: DataFrame, key: str, value: str, patterns, index: S.Index, corpus: DataFrame, stem: str = "") -> DataFrame:
    """key, value: the distinct tuples with a safe sentence in the collection; a conservative set of correct ones.

    All phrases go in one job, each by its rarest word; texts meet only the phrases they may hold.
    """
    distinct = tuples.select(key, value).distinct()
    wanted = instantiate(distinct, key, value, patterns, stem).withColumn("qid", F.xxhash64("phrase"))
    hit = S.search_phrases(index, corpus, wanted.select("qid", "phrase").distinct()).select("qid").distinct()
    return wanted.join(hit, "qid", "left_semi").select(key, value).distinct()
