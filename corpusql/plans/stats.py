"""Collection statistics: what the cost model needs, offline by sampling and online by hit counts."""

from __future__ import annotations

import math
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpusql.functions.measures import t_quantile
from corpusql.functions.staging import bounded, stage
from corpusql.functions.text import words_of
from corpusql.operators import clean, retrieve
from corpusql.operators import search as S
from corpusql.operators.sampling import SampleParams, enough, hash_order, limit_of
from corpusql.operators.verify import verify
from corpusql.plans.cost import PickStats, combine_strata, docs_prom_const, join_cardinality
from corpusql.plans.spj import CONST_PROBE, FULL_SCAN, PROMISING, SpjQuery, conditioned

STATISTICS = ("tuples", "correct", "retrieve_s", "extract_s")


@dataclass
class Stratum:
    size: int
    n: int
    converged: bool
    tuples: float
    correct: float
    retrieve_s: float
    extract_s: float
    sample_tuples: int


@dataclass
class StatsCatalog:
    """Statistics of one collection; a few hundred numbers."""

    n_docs: int
    strata: dict = field(default_factory=dict)  # (relation, extractor) -> (promising, rest)
    query_hits: dict = field(default_factory=dict)  # (relation, extractor) -> hits of each learned query
    cooccur: dict = field(default_factory=dict)  # (relation, attribute, extractor) -> bool
    join_sizes: dict = field(default_factory=dict)  # sorted ((relation, extractor, retrieval), ...) -> size
    hits: dict = field(default_factory=dict)  # constant -> hit count
    counter: object = None  # function from a list of constants to their joint hit count
    boost: bool = True
    join_floor: float = 0.0

    def offline(self, relation: str, extractor: str, retrieval: str) -> PickStats:
        p, rest = self.strata[relation, extractor]
        if retrieval == PROMISING:
            return PickStats(p.size, p.retrieve_s, p.extract_s, p.tuples, p.correct)
        mixed = [combine_strata(getattr(p, s), getattr(rest, s), p.size, rest.size) for s in ("retrieve_s", "extract_s", "tuples", "correct")]
        return PickStats(self.n_docs, *mixed)

    def docs_const(self, consts: tuple[str, ...]) -> int:
        """Hits of all constants together, asked once."""
        if consts not in self.hits:
            self.hits[consts] = self.counter(list(consts))
        return self.hits[consts]

    def pick(self, q: SpjQuery, p) -> PickStats:
        if p.retrieval in (FULL_SCAN, PROMISING):
            return self.offline(p.relation, p.extractor, p.retrieval)
        conds = conditioned(q, _Rel(self, p.relation))
        h_const = self.docs_const(tuple(t for _, t in conds))
        prom, rest = self.strata[p.relation, p.extractor]
        mode = "cooccurring" if any(self.cooccur.get((p.relation, a, p.extractor)) for a, _ in conds) else "independent"
        both = docs_prom_const(self.n_docs, h_const, prom.size, self.query_hits[p.relation, p.extractor], mode)
        if p.retrieval != CONST_PROBE:
            return PickStats(both, prom.retrieve_s, prom.extract_s, prom.tuples, prom.correct)
        scan = self.offline(p.relation, p.extractor, FULL_SCAN)
        mixed = [combine_strata(getattr(prom, s), getattr(rest, s), both, max(h_const - both, 0)) for s in ("extract_s", "tuples", "correct")]
        return PickStats(h_const, scan.retrieve_s, *mixed)

    def join_card(self, q: SpjQuery, picks) -> float:
        """Scaled from the sample join of the counterparts without constants."""
        base = [(p.relation, p.extractor, FULL_SCAN if p.retrieval in (FULL_SCAN, CONST_PROBE) else PROMISING) for p in picks]
        j = self.join_sizes.get(tuple(sorted(base)), 0)
        sizes = []
        for r, e, x in base:
            prom, rest = self.strata[r, e]
            sizes.append(prom.sample_tuples + (rest.sample_tuples if x == FULL_SCAN else 0))
        return join_cardinality(j, [self.pick(q, p) for p in picks], sizes, self.join_floor)

    columns: dict = field(default_factory=dict)  # relation -> its columns that texts hold

    def rows(self) -> list[tuple]:
        """relation, extractor, stratum, statistic, value."""
        out = []
        for (r, e), both in self.strata.items():
            for name, s in zip(("promising", "rest"), both):
                out += [(r, e, name, k, float(v)) for k, v in vars(s).items()]
            out += [(r, e, f"query_{i}", "hits", float(n)) for i, n in enumerate(self.query_hits[r, e])]
        out += [(r, e, a, "cooccur", float(v)) for (r, a, e), v in self.cooccur.items()]
        out += [("|".join("/".join(t) for t in k), "", "", "join_size", float(v)) for k, v in self.join_sizes.items()]
        return out + [("", "", "", "n_docs", float(self.n_docs))]

    def save(self, spark, path: str) -> None:
        spark.createDataFrame(self.rows(), "relation string, extractor string, stratum string, statistic string, value double").coalesce(1).write.mode("overwrite").parquet(path)


def load(spark, path: str, index: S.Index | None = None, columns: dict | None = None) -> StatsCatalog:
    out, strata = StatsCatalog(0, columns=columns or {}), {}
    for r, e, s, k, v in (tuple(x) for x in spark.read.parquet(path).collect()):
        if k == "n_docs":
            out.n_docs = int(v)
        elif k == "join_size":
            out.join_sizes[tuple(tuple(t.split("/")) for t in r.split("|"))] = int(v)
        elif k == "cooccur":
            out.cooccur[r, s, e] = bool(v)
        elif k == "hits":
            out.query_hits.setdefault((r, e), {})[int(s.split("_")[1])] = int(v)
        else:
            strata.setdefault((r, e), {}).setdefault(s, {})[k] = v
    for k, both in strata.items():
        out.strata[k] = tuple(
            Stratum(int(b["size"]), int(b["n"]), bool(b["converged"]), b["tuples"], b["correct"], b["retrieve_s"], b["extract_s"], int(b["sample_tuples"]))
            for b in (both["promising"], both["rest"])
        )
        out.query_hits[k] = [n for _, n in sorted(out.query_hits.get(k, {}).items())]
    if index is not None:
        out.counter = hit_counter(index)
    return out


class _Rel:
    """Enough of a relation for conditioned()."""

    def __init__(self, stats: StatsCatalog, name: str):
        self.written = stats.columns[name]


def hit_counter(index: S.Index):
    return lambda consts: S.count_hits(index, [w for c in consts for w in words_of(c)])


def unit_cost(docs: DataFrame, cost: float, *keep: str) -> DataFrame:
    """doc_id, kept columns, retrieve_s, extract_s by characters: the same everywhere, for tests and comparisons."""
    n = F.length("text")
    return docs.select("doc_id", *keep, (1 + n / 1e4).alias("retrieve_s"), (F.lit(cost) * n / 1e3).alias("extract_s"))


def preprocess(engine, params: SampleParams = SampleParams(), reuse_samples: bool = True) -> StatsCatalog:
    """Offline statistics of every extractor: strata sizes, sequential samples, verification, join sizes, co-occurrence.

    All extractors advance together: one job per doubling of the sample extracts for those still open.
    """
    spark, index, corpus = engine.spark, engine.index, engine.corpus
    stats = StatsCatalog(index.n_docs, counter=hit_counter(index), columns={r.name: r.written for r in engine.catalog.relations.values()})
    ids = stage(corpus.select("doc_id", hash_order(params).alias("o")), "ids")
    keys = [(r.name, e) for r in engine.catalog.relations.values() for e in r.extractors]
    prom: dict[tuple, DataFrame] = {}
    for k in keys:
        queries = engine.learned[k]
        got = S.search_many(index, retrieve.query_frame(spark, queries)) if queries else spark.createDataFrame([], "qid long, doc_id long")
        got = stage(got, "promising")
        per = {r["qid"]: r["n"] for r in got.groupBy("qid").agg(F.count(F.lit(1)).alias("n")).collect()}
        stats.query_hits[k] = [per.get(i, 0) for i in range(len(queries))]
        prom[k] = got.select("doc_id").distinct()
    sizes = {k: prom[k].count() for k in keys}
    open_ = {(k, s): params.min_n for k in keys for s in ("promising", "rest")}
    population = {(k, "promising"): sizes[k] for k in keys} | {(k, "rest"): index.n_docs - sizes[k] for k in keys}
    done: dict = {}
    raw_of: dict = {}
    while open_:
        parts = []
        for (k, s), n in open_.items():
            side = ids.join(bounded(prom[k]), "doc_id", "left_semi" if s == "promising" else "left_anti")
            n = min(n, limit_of(population[k, s], params))
            parts.append(side.orderBy("o", "doc_id").limit(n).select("doc_id", F.lit(k[0]).alias("r"), F.lit(k[1]).alias("e"), F.lit(s).alias("s")))
        tags = stage(reduce(DataFrame.union, parts), "sample-tags")
        texts = stage(corpus.join(bounded(tags.select("doc_id").distinct()), "doc_id", "left_semi"), "sample-texts")
        raws, costs = [], []
        for k in {k for k, _ in open_}:
            ex = engine.extractors[k]
            own = texts.join(bounded(tags.where((F.col("r") == k[0]) & (F.col("e") == k[1])).select("doc_id", "s")), "doc_id")
            raws.append(
                ex.apply(own).select("doc_id", F.col(ex.key[0]).alias("key"), F.col(ex.attrs[0]).alias("value"), F.lit(k[0]).alias("r"), F.lit(k[1]).alias("e"))
            )
            costs.append(engine.cost_of(own, ex).join(own.select("doc_id", "s"), "doc_id").withColumns({"r": F.lit(k[0]), "e": F.lit(k[1])}))
        raw = stage(reduce(DataFrame.union, raws), "sample-tuples")
        ok = [
            proven(raw.where(F.col("r") == r.name), r, index, corpus).withColumns({"r": F.lit(r.name), "ok": F.lit(1)})
            for r in engine.catalog.relations.values()
        ]
        marked = raw.join(bounded(stage(reduce(DataFrame.union, ok), "verified")), ["r", "key", "value"], "left")
        per_doc = marked.groupBy("doc_id", "r", "e").agg(F.count(F.lit(1)).alias("tuples"), F.sum(F.coalesce("ok", F.lit(0))).alias("correct"))
        cost = reduce(DataFrame.unionByName, costs)
        full = cost.join(per_doc, ["doc_id", "r", "e"], "left").fillna(0, ["tuples", "correct"])
        aggs = [f(s).alias(f"{n}_{s}") for s in STATISTICS for n, f in (("m", F.avg), ("d", F.stddev_samp))]
        rows = {(r["r"], r["e"], r["s"]): r for r in full.groupBy("r", "e", "s").agg(F.count(F.lit(1)).alias("n"), F.sum("tuples").alias("t"), *aggs).collect()}
        still = {}
        for (k, s), n in open_.items():
            row, pop = rows.get((*k, s)), population[k, s]
            most = limit_of(pop, params)
            if row is None:
                done[k, s] = Stratum(pop, 0, pop == 0, 0.0, 0.0, 0.0, 0.0, 0)
                continue
            fine = all(enough(row["n"], row[f"m_{x}"], row[f"d_{x}"] or 0.0, pop, params) for x in STATISTICS)
            if fine or n >= most:
                done[k, s] = Stratum(pop, row["n"], fine, *[float(row[f"m_{x}"]) for x in STATISTICS], int(row["t"]))
                raw_of[k, s] = raw.where((F.col("r") == k[0]) & (F.col("e") == k[1])).join(
                    tags.where((F.col("r") == k[0]) & (F.col("e") == k[1]) & (F.col("s") == s)).select("doc_id"), "doc_id", "left_semi"
                )
            else:
                still[k, s] = 2 * n
        open_ = still
    stats.strata = {k: (done[k, "promising"], done[k, "rest"]) for k in keys}
    stats.join_sizes = sample_joins(raw_of if reuse_samples else fresh_samples(engine, prom, population, params), keys)
    values = stage(reduce(DataFrame.union, [raw_of[x].select("r", "key", "value") for x in raw_of]), "values") if raw_of else None
    if values is not None:
        stats.cooccur = cooccurrence(engine, values, prom)
    return stats


def proven(raw: DataFrame, relation, index: S.Index, corpus: DataFrame) -> DataFrame:
    """key, value: the distinct tuples taken as correct; all of them if the relation is trusted."""
    if relation.trusted:
        return raw.select("key", "value").distinct()
    return verify(raw, "key", "value", relation.safe_patterns, index, corpus, relation.key_stem)


def fresh_samples(engine, prom: dict, population: dict, params: SampleParams) -> dict:
    """Raw tuples of samples independent of those of the single-relation statistics: another hash order."""
    out = {}
    other = hash_order(SampleParams(seed=params.seed + 1))
    for (k, s), pop in population.items():
        side = engine.corpus.join(bounded(prom[k]), "doc_id", "left_semi" if s == "promising" else "left_anti")
        ex = engine.extractors[k]
        raw = ex.apply(side.orderBy(other, "doc_id").limit(limit_of(pop, params)))
        out[k, s] = stage(raw.select("doc_id", F.col(ex.key[0]).alias("key"), F.col(ex.attrs[0]).alias("value"), F.lit(k[0]).alias("r")), "fresh")
    return out


def sample_joins(raw_of: dict, keys) -> dict:
    """Join sizes of the samples of every combination of one (extractor, retrieval) per relation, in one job.

    Every set of two or more relations has its own sizes, as queries may need some of them only. Key strings
    are reconciled among the samples first; duplicates count, as tuples per document do.
    """
    parts = []
    for (k, s), raw in raw_of.items():
        for x in (FULL_SCAN, PROMISING) if s == "promising" else (FULL_SCAN,):
            parts.append(raw.select("key", F.lit(k[0]).alias("r"), F.lit("/".join((*k, x))).alias("tag")))
    relations = sorted({k[0] for k in keys})
    if len(relations) < 2 or not parts:
        return {}
    pooled = stage(reduce(DataFrame.union, parts), "join-samples")
    names = stage(pooled.select(F.col("key").alias("surface")).distinct(), "surfaces")
    canon = clean.canonicalize(clean.entity_groups(stage(clean.similar_keys(names), "pairs")))
    counted = clean.rewrite_keys(pooled, stage(canon, "canon"), ("key",)).groupBy("key", "r", "tag").agg(F.count(F.lit(1)).alias("n"))
    # A key has as many counts as there are picks, and its combinations are those of plans.
    own = [F.collect_list(F.when(F.col("r") == r, F.struct("tag", "n"))).alias(f"c{i}") for i, r in enumerate(relations)]
    joined = counted.groupBy("key").agg(*own)
    left_out = F.array(F.struct(F.lit(None).cast("string").alias("tag"), F.lit(1).cast("long").alias("n")))
    for i in range(len(relations)):
        joined = joined.withColumn(f"c{i}", F.explode(F.concat(left_out, f"c{i}")))
    used = F.array_compact(F.array(*[F.col(f"c{i}.tag") for i in range(len(relations))]))
    size = reduce(lambda a, b: a * b, [F.col(f"c{i}.n") for i in range(len(relations))])
    rows = joined.select(used.alias("tags"), size.alias("n")).where(F.size("tags") > 1).groupBy("tags").agg(F.sum("n").alias("j")).collect()
    return {tuple(sorted(tuple(t.split("/")) for t in r["tags"])): int(r["j"]) for r in rows}


def paired_t(pairs: list[tuple[float, float]]) -> float:
    """t statistic of the differences of paired observations."""
    d = [x - y for x, y in pairs]
    m = len(d)
    if m < 2:
        return 0.0
    mean = sum(d) / m
    sd = math.sqrt(sum((x - mean) ** 2 for x in d) / (m - 1))
    return math.inf if sd == 0 and mean > 0 else 0.0 if sd == 0 else mean / (sd / math.sqrt(m))


def cooccurrence(engine, values: DataFrame, prom: dict, most: int = 40, alpha: float = 0.05, effect: float = 0.0) -> dict:
    """For each relation attribute and extractor: do constants appear in promising documents more than by chance?

    A paired t test of observed joint hits against those of independence; effect can ask for a least share
    of joint hits besides.
    """
    index, out = engine.index, {}
    for r in engine.catalog.relations.values():
        for col, attr in (("key", r.key[0]), ("value", r.attrs[0])):
            sample = values.where(F.col("r") == r.name).select(F.col(col).alias("c")).distinct().orderBy(F.xxhash64("c"), "c").limit(most)
            from corpusql.functions.text import tokens

            wanted = sample.select(F.xxhash64("c").alias("qid"), F.explode(tokens(F.col("c"))).alias("token"))
            hit = stage(S.search_many(index, stage(wanted, "wanted")), "constant-hits")
            all_hits = {x["qid"]: x["n"] for x in hit.groupBy("qid").agg(F.count(F.lit(1)).alias("n")).collect()}
            tagged = reduce(DataFrame.union, [prom[r.name, e].select("doc_id", F.lit(e).alias("e")) for e in r.extractors])
            joint = {(x["qid"], x["e"]): x["n"] for x in hit.join(tagged, "doc_id").groupBy("qid", "e").agg(F.count(F.lit(1)).alias("n")).collect()}
            sizes = {x["e"]: x["n"] for x in tagged.groupBy("e").agg(F.count(F.lit(1)).alias("n")).collect()}
            for e in r.extractors:
                pairs = [(joint.get((c, e), 0), n * sizes.get(e, 0) / max(index.n_docs, 1)) for c, n in all_hits.items()]
                share = sum(x for x, _ in pairs) / max(sum(all_hits.values()), 1)
                out[r.name, attr, e] = len(pairs) > 1 and paired_t(pairs) > t_quantile(1 - alpha, len(pairs) - 1) and share >= effect
    return out
