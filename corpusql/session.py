"""The engine: a collection with its catalog, index, extractors, learned queries and statistics."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from corpusql.catalog import Catalog, supplier_catalog
from corpusql.extractors import base as B
from corpusql.extractors.literal import train_literal
from corpusql.extractors.weighted import train_weighted, tune
from corpusql.functions.staging import stage
from corpusql.operators import search as S
from corpusql.operators.querylearn import labelled_documents, learn_queries
from corpusql.operators.sampling import SampleParams
from corpusql.plans import baselines, execute, optimizer, spj, stats
from corpusql.sources import planted


@dataclass
class Engine:
    spark: SparkSession
    catalog: Catalog
    corpus: DataFrame  # doc_id, text
    index: S.Index | None  # None where every retrieval is a full scan
    extractors: dict = field(default_factory=dict)  # (relation, name) -> Extractor
    learned: dict = field(default_factory=dict)  # (relation, name) -> keyword queries
    stats: stats.StatsCatalog | None = None
    clock: str = "unit"
    batches: int = 8  # of the wall clock
    memo: dict | None = None  # cleaned relations of full scans, which hold for any query; None keeps nothing
    preprocess_seconds: float = 0.0

    def cost_of(self, docs: DataFrame, extractor) -> DataFrame:
        """doc_id, retrieve_s, extract_s by the engine's clock.

        The wall clock times hashed batches of docs. A document has its batch's mean, whose distance from
        the mean of all is widened by the root of a batch's size, as far as no time falls below a tenth of
        the mean: so the spread is about that of documents.
        """
        if self.clock == "unit":
            return stats.unit_cost(docs, extractor.cost)
        number = F.pmod(F.xxhash64("doc_id"), F.lit(self.batches)).cast("int")
        docs = stage(docs.withColumn("batch", number), "timed", "batch")
        sizes = {r["batch"]: r["count"] for r in docs.groupBy("batch").count().collect()}

        def seconds(df):
            t = time.perf_counter()
            df.write.format("noop").mode("overwrite").save()
            return time.perf_counter() - t

        seconds(extractor.apply(docs.limit(1)))  # code is compiled before it is timed
        rows = []
        for b, n in sizes.items():
            part = docs.where(F.col("batch") == b)
            read = seconds(part)
            rows.append((b, n, read / n, max(seconds(extractor.apply(part)) - read, 0.0) / n))
        total = max(sum(sizes.values()), 1)
        wide = [[r[0] for r in rows]]
        for i in (2, 3):
            mean, least = sum(r[1] * r[i] for r in rows) / total, min((r[i] for r in rows), default=0.0)
            factor = (total / max(len(rows), 1)) ** 0.5
            factor = min(factor, 0.9 * mean / (mean - least)) if mean > least else 1.0
            wide.append([mean + (r[i] - mean) * max(factor, 1.0) for r in rows])
        wide = list(zip(*wide))
        timed = self.spark.createDataFrame(wide, "batch int, retrieve_s double, extract_s double")
        return docs.select("doc_id", "batch").join(F.broadcast(timed), "batch").drop("batch")

    def preprocess(self, params: SampleParams = SampleParams()) -> "Engine":
        t = time.perf_counter()
        self.stats = stats.preprocess(self, params)
        self.preprocess_seconds = time.perf_counter() - t
        return self

    def parse(self, sql: str) -> spj.SpjQuery:
        return spj.parse_spj(self.spark, sql, self.catalog)

    def choose(self, q: spj.SpjQuery, w: float, **kw) -> optimizer.RankedPlan:
        return optimizer.choose_plan(q, w, self.stats, self.catalog, **kw)

    def sql(self, text: str, w: float = 0.5, **kw) -> DataFrame:
        """Parse, choose the plan of the highest proxy goodness, run it."""
        q = self.parse(text)
        return self.run(q, self.choose(q, w).strategy, **kw).df

    def explain(self, text: str, w: float = 0.5) -> DataFrame:
        """The ranked plans with their estimates."""
        return optimizer.explain_costs(self.spark, optimizer.rank_plans(self.parse(text), w, self.stats, self.catalog), w)

    def run(self, q: spj.SpjQuery, strategy: optimizer.Strategy, **kw) -> execute.Result:
        return execute.execute(self, q, strategy, **kw)

    def baseline(self, q: spj.SpjQuery, name: str) -> optimizer.Strategy:
        return baselines.baseline_plan(q, name, baselines.fixed_baselines(self.catalog, self.stats)[name], self.catalog)

    def sql_over(self, text: str, strategy: optimizer.Strategy, **kw) -> DataFrame:
        """Any SQL over the cleaned view, under its name, as one strategy yields it; not chosen by the optimizer."""
        view = next(v for v in self.catalog.views if v in text)
        q = spj.bind(spj.SpjQuery(view, ("*",)), self.catalog)
        self.run(q, strategy, **kw).df.createOrReplaceTempView(view)
        return self.spark.sql(text)


SEEDS = 10


def train_extractors(spark, catalog: Catalog, train: DataFrame, truth: dict[str, DataFrame], names=None) -> dict:
    """(relation, name) -> extractor; truth(key, value) gives the seeds, ten by hash, and the labels for tuning."""

    def literal(r, known, seeds):
        return {(r.name, "boot_literal"): train_literal(train, seeds, r, B.TAGGINGS[r.name])}

    def weighted(r, known, seeds):
        base = train_weighted(train, seeds, r, B.TAGGINGS[r.name])
        return {(r.name, n): e for n, e in tune(base, train, known).items()}

    jobs = []
    for r in catalog.relations.values():
        known = stage(truth[r.name], "truth")
        seeds = stage(known.orderBy(F.xxhash64("key"), "key", "value").limit(SEEDS), "seeds")
        jobs.append((literal, r, known, seeds))
        if names is None or any("weighted" in n for n in names):
            jobs.append((weighted, r, known, seeds))
    out = {}
    for got in in_parallel([lambda j=j: j[0](*j[1:]) for j in jobs]):
        out |= got
    return out


def in_parallel(tasks: list, threads: int = 4) -> list:
    """Independent chains of Spark jobs side by side: their driver-side waits overlap."""
    from concurrent.futures import ThreadPoolExecutor

    with ThreadPoolExecutor(threads) as pool:
        return [f.result() for f in [pool.submit(t) for t in tasks]]


def planted_engine(spark: SparkSession, sf_dir: str, learner: str = "greedy_rules", names=None, sample: int = 600) -> tuple[Engine, DataFrame, DataFrame]:
    """(engine over the test split, planted slots, training documents); nothing is sampled for statistics yet."""
    slots = stage(planted.slots(spark, sf_dir), "slots")
    docs = stage(planted.planted(spark, sf_dir, slots), "planted")
    train = docs.where("split = 0").select("doc_id", "text")
    test = docs.where("split = 1").select("doc_id", "text")
    catalog = supplier_catalog()
    if names:
        for r in list(catalog.relations.values()):
            catalog.relation(r.name, r.key, r.attrs, names, r.safe_patterns, r.key_stem)
    true = slots.where("kind = 'true'").where(F.pmod(planted.h32(F.concat(F.lit("split|"), F.col("doc_id").cast("string"))), F.lit(2)) == 0)
    truth = {
        "located_in": true.where("f = 'loc'").select(F.col("supplier").alias("key"), "value").distinct(),
        "key_account": true.where("f = 'acct'").select(F.col("supplier").alias("key"), "value").distinct(),
    }
    extractors = train_extractors(spark, catalog, train, truth, names)

    def learn(r, n):
        likely = train.where(F.col("text").rlike(B.TAGGINGS[r.name].key))
        lab = labelled_documents(train, extractors[r.name, n], sample, likely)
        return (r.name, n), learn_queries(lab, method=learner, excluded=r"\d")

    learned = dict(in_parallel([lambda r=r, n=n: learn(r, n) for r in catalog.relations.values() for n in r.extractors]))
    test = stage(test, "test")
    engine = Engine(spark, catalog, test, S.build_index(test), extractors, learned)
    return engine, slots, train
