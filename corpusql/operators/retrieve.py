"""The four retrieval strategies: which documents an extractor is fed with."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpusql.functions.staging import bounded, stage
from corpusql.functions.text import words_of
from corpusql.operators import search as S
from corpusql.plans.spj import CONST_PROBE, FULL_SCAN, PROMISING


def full_scan(corpus: DataFrame) -> DataFrame:
    """Every document; complete for any extractor."""
    return corpus.select("doc_id")


def const_probe(index: S.Index, corpus: DataFrame, consts: list[str]) -> DataFrame:
    """Documents that hold all constants of the relation's conditions, each as a phrase."""
    found = [S.search_all(index, [c]) if len(words_of(c)) == 1 else S.search_phrase(index, corpus, c) for c in consts]
    return reduce(lambda a, b: a.join(b, "doc_id", "left_semi"), found)


def query_frame(spark, queries: list[tuple[str, ...]], first: int = 0) -> DataFrame:
    rows = [(first + i, t) for i, q in enumerate(queries) for w in q for t in words_of(w)]
    return spark.createDataFrame(rows, "qid long, token string")


def promising(index: S.Index, queries: list[tuple[str, ...]]) -> DataFrame:
    """Documents that match one of an extractor's learned queries."""
    spark = index.postings.sparkSession
    if not queries:
        return spark.createDataFrame([], "doc_id long")
    return S.search_many(index, query_frame(spark, queries)).select("doc_id").distinct()


def promising_const(index: S.Index, corpus: DataFrame, queries, consts: list[str]) -> DataFrame:
    """Promising documents that hold the constants too: both id sets, intersected."""
    return promising(index, queries).join(const_probe(index, corpus, consts), "doc_id", "left_semi")


def retrieve(kind: str, index: S.Index, corpus: DataFrame, queries, consts: list[str]) -> DataFrame:
    if kind == FULL_SCAN:
        return full_scan(corpus)
    if kind == CONST_PROBE:
        return const_probe(index, corpus, consts)
    if kind == PROMISING:
        return promising(index, queries)
    return promising_const(index, corpus, queries, consts)


def fetch(corpus: DataFrame, ids: DataFrame | None) -> DataFrame:
    """The chosen documents' texts: ids are broadcast if few, else both sides meet by doc_id."""
    if ids is None:
        return corpus
    return corpus.join(bounded(stage(ids, "ids")), "doc_id", "left_semi")
