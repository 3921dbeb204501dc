"""The native source view through the engine: learned queries, statistics, optimizer and full runs."""

from __future__ import annotations

from functools import lru_cache

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpusql.functions.staging import stage
from corpusql.operators import search as S
from corpusql.operators.querylearn import labelled_documents, learn_queries
from corpusql.operators.sampling import SampleParams
from corpusql.plans.optimizer import extract_then_query
from corpusql.session import Engine
from corpusql.sources import native as N

LICENSE = "Licensed under the Apache License, Version 2.0."
#: Conditions on a value, on the key and on both, and a projection.
STATEMENTS = {
    "n01": f"SELECT source, email FROM source_info WHERE license = '{LICENSE}'",
    "n02": "SELECT license, phone FROM source_info WHERE source = 'src3'",
    "n03": f"SELECT license, ip FROM source_info WHERE license = '{LICENSE}' AND source = 'src3'",
    "n04": "SELECT source, license, email FROM source_info",
}


def source_engine(spark, sf_dir: str, sample: int = 600) -> Engine:
    """An engine over all documents whose keys come from a metadata column; nothing is sampled for statistics yet."""
    corpus, catalog = N.documents(spark, sf_dir), N.source_catalog()
    extractors, learned = {}, {}
    for attr, (pattern, _) in N.SOURCE_PATTERNS.items():
        ex = N.source_extractor(attr)
        k = ex.relation, ex.name
        extractors[k] = ex
        likely = corpus.where(F.col("text").rlike(pattern))
        learned[k] = learn_queries(labelled_documents(corpus, ex, sample, likely), excluded=r"\d")
    return Engine(spark, catalog, corpus, S.build_index(corpus.select("doc_id", "text")), extractors, learned, memo={})


@lru_cache(maxsize=2)
def _engine(app: str, spark, sf_dir: str) -> Engine:
    return source_engine(spark, sf_dir)


def engine(spark, sf_dir: str) -> Engine:
    return _engine(spark.sparkContext.applicationId, spark, sf_dir)


def scan(spark, sf_dir: str, name: str) -> DataFrame:
    """A statement by extraction from all documents."""
    e = engine(spark, sf_dir)
    q = e.parse(STATEMENTS[name])
    return e.run(q, extract_then_query(q, e.catalog, {r.name: r.extractors[0] for r in e.catalog.relations.values()})).df


def choices(spark, sf_dir: str, ws=(0.0, 0.5, 1.0)) -> DataFrame:
    """query, w, plan, estimated and spent unit seconds against those of the scan, answers, and how many of them the scan has too."""
    e, rows = engine(spark, sf_dir), []
    if e.stats is None:
        e.preprocess(SampleParams(min_n=60))
    for name, text in STATEMENTS.items():
        q = e.parse(text)
        best = extract_then_query(q, e.catalog, {r.name: r.extractors[0] for r in e.catalog.relations.values()})
        full = e.run(q, best)
        whole = stage(full.df.distinct(), "whole")
        n_whole, seen = whole.count(), {}
        for w in ws:
            chosen = e.choose(q, w)
            if chosen.strategy not in seen:
                got = e.run(q, chosen.strategy)
                mine = stage(got.df.distinct(), "mine")
                seen[chosen.strategy] = got.unit_seconds, mine.count(), mine.intersect(whole).count()
            s = chosen.estimate
            rows.append((name, w, chosen.strategy.id, float(s.seconds), *map(float, seen[chosen.strategy][:1]), float(full.unit_seconds), *seen[chosen.strategy][1:], n_whole))
    shape = "query string, w double, plan string, est_seconds double, seconds double, scan_seconds double, answers long, shared long, scan_answers long"
    return spark.createDataFrame(rows, shape)
