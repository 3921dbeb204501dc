"""Running a strategy: retrieve, extract, stage, clean, answer; stop rules and an extraction cache."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from corpusql.functions.staging import stage
from corpusql.operators import clean as C
from corpusql.operators import retrieve as R
from corpusql.operators import view as V
from corpusql.operators.sampling import SampleParams, hash_order
from corpusql.plans.optimizer import Strategy
from corpusql.plans.spj import FULL_SCAN, SpjQuery, conditioned, needed_relations
from corpusql.plans.stats import unit_cost


@dataclass
class Result:
    df: DataFrame
    strategy: Strategy
    n_docs: dict[str, int] = field(default_factory=dict)
    unit_seconds: float = 0.0
    wall_seconds: float = 0.0
    canon: DataFrame | None = None


def ids_of(engine, q: SpjQuery, pick) -> DataFrame | None:
    """Ids of the documents that a pick retrieves; None for all."""
    if pick.retrieval == FULL_SCAN:
        return None
    rel = engine.catalog.relations[pick.relation]
    consts = [t for _, t in conditioned(q, rel)]
    return R.retrieve(pick.retrieval, engine.index, engine.corpus, engine.learned.get((pick.relation, pick.extractor), []), consts)


def extract(engine, pick, docs: DataFrame, cache: "ExtractionCache | None" = None) -> DataFrame:
    ex = engine.extractors[pick.relation, pick.extractor]
    return cache.extract(ex, docs) if cache else ex.apply(docs)


def execute(
    engine, q: SpjQuery, strategy: Strategy, options: C.CleaningOptions = C.CleaningOptions(), reconcile_constants: bool = False,
    cache: "ExtractionCache | None" = None, within: DataFrame | None = None, share_scan: bool = False,
) -> Result:
    """Steps from retrieval to the answer. Only ids and tuples are shuffled, texts only to meet many ids.

    within limits all retrievals to the given ids (for stop rules); share_scan fetches the texts once
    where relations retrieve the same documents by a full scan.
    """
    began = time.perf_counter()
    scan = engine.memo is not None and within is None and cache is None and all(p.retrieval == FULL_SCAN for p in strategy.picks)
    if scan and (strategy, options) in engine.memo:
        cleaned, canon, n_docs, unit = engine.memo[strategy, options]
    else:
        cleaned, canon, n_docs, unit = cleaned_relations(engine, q, strategy, options, cache, within, share_scan)
        if scan:
            cleaned = {n: stage(df, f"clean-{n}") for n, df in cleaned.items()}
            engine.memo[strategy, options] = cleaned, canon, n_docs, unit
    key = engine.catalog.key_of(q.view)
    asked = q
    if reconcile_constants and canon is not None:
        asked = map_constants(q, canon, key)
    view = V.build_view([cleaned[r.name] for r in needed_relations(q, engine.catalog) if r.name in cleaned], key, asked.where)
    return Result(V.answer(view, asked), strategy, n_docs, unit, time.perf_counter() - began, canon)


def cleaned_relations(engine, q: SpjQuery, strategy: Strategy, options: C.CleaningOptions, cache, within, share_scan: bool):
    """Retrieval, extraction and cleaning: (relations, canonical names or None, documents per relation, unit seconds)."""
    raws, n_docs, unit, fetched = {}, {}, 0.0, {}
    for p in strategy.picks:
        ids = ids_of(engine, q, p)
        if within is not None:
            ids = within if ids is None else ids.join(within, "doc_id", "left_semi")
        key = (p.retrieval,) if share_scan and ids is None else p
        if key not in fetched:
            fetched[key] = R.fetch(engine.corpus, ids)
        docs = fetched[key]
        ex = engine.extractors[p.relation, p.extractor]
        counted = [F.count(F.lit(1)).alias("n"), F.sum(F.col("retrieve_s") + F.col("extract_s")).alias("s")]
        if engine.clock == "unit" and cache is None:  # counted while the texts pass by: they are read once
            spent = Observation()
            docs = unit_cost(docs, ex.cost, *[c for c in docs.columns if c != "doc_id"]).observe(spent, *counted)
            raws[p.relation] = stage(extract(engine, p, docs), f"raw-{p.relation}")
            cost = spent.get
        else:
            cost = engine.cost_of(docs, ex).agg(*counted).first()
            raws[p.relation] = stage(extract(engine, p, docs, cache), f"raw-{p.relation}")
        n_docs[p.relation], unit = cost["n"], unit + (cost["s"] or 0.0)
    rels = {r.name: r for r in needed_relations(q, engine.catalog) if r.name in raws}
    cleaned, canon = C.clean(raws, next(iter(rels.values())).key, {n: r.attrs for n, r in rels.items()}, options)
    return cleaned, canon, n_docs, unit


def map_constants(q: SpjQuery, canon: DataFrame, key: tuple[str, ...]) -> SpjQuery:
    """q with key constants replaced by the canonical names of their groups."""
    where = []
    for a, t in q.where:
        row = canon.where(F.col("surface") == t).select("canonical").first() if a in key else None
        where.append((a, row["canonical"] if row else t))
    return SpjQuery(q.view, q.select, tuple(where), q.distinct, q.name)


def stop_after_tuples(engine, q, strategy, k: int, first: int = 64, params: SampleParams = SampleParams(), **kw) -> Result:
    """Growing hash-ordered batches of documents until the answer has k tuples, or all documents are read."""
    n = first
    while True:
        part = stage(engine.corpus.select("doc_id").orderBy(hash_order(params), "doc_id").limit(n), "batch")
        out = execute(engine, q, strategy, within=part, **kw)
        out.df = stage(out.df.distinct(), "answer")
        if out.df.limit(k).count() >= k or n >= engine.index.n_docs:
            out.df = out.df.limit(k)
            return out
        n *= 4


def stop_after_time(engine, q, strategy, seconds: float, first: int = 64, params: SampleParams = SampleParams(), **kw) -> Result:
    """The answer of the largest batch that ends in time; batches grow, and the next must be expected to fit."""
    n, spent, best = first, 0.0, None
    while True:
        part = stage(engine.corpus.select("doc_id").orderBy(hash_order(params), "doc_id").limit(n), "batch")
        t = time.perf_counter()
        out = execute(engine, q, strategy, within=part, **kw)
        out.df = stage(out.df, "answer")
        took = time.perf_counter() - t
        spent += took
        best = out if best is None or spent <= seconds else best
        if n >= engine.index.n_docs or spent + took > seconds:
            return best
        n *= 2


class ExtractionCache:
    """Tuples of earlier extractions by extractor and document: only documents not seen yet are extracted.

    Tables of ids and tuples under one folder per extractor are appended to; an anti-join finds what is new.
    """

    def __init__(self, path: str):
        self.path = path.rstrip("/")

    def _read(self, spark, kind: str, ex, schema):
        from pyspark.errors import AnalysisException

        try:
            return spark.read.schema(schema).parquet(f"{self.path}/{ex.relation}/{ex.name}/{kind}")
        except AnalysisException:
            return spark.createDataFrame([], schema)

    def extract(self, ex, docs: DataFrame) -> DataFrame:
        spark = docs.sparkSession
        seen = self._read(spark, "ids", ex, "doc_id long")
        new = stage(docs.join(seen, "doc_id", "left_anti"), "new-docs")
        where = f"{self.path}/{ex.relation}/{ex.name}"
        if new.limit(1).count():
            ex.apply(new).write.mode("append").parquet(f"{where}/tuples")
            new.select("doc_id").write.mode("append").parquet(f"{where}/ids")
        schema = ", ".join(["doc_id long", *[f"{c} string" for c in (*ex.key, *ex.attrs)], "confidence double"])
        return self._read(spark, "tuples", ex, schema).join(docs.select("doc_id"), "doc_id", "left_semi")
