"""Bootstrapping of weighted-context patterns with confidence scores, and its three tuned versions."""

from __future__ import annotations

import math
from collections import Counter
from dataclasses import dataclass, replace
from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpusql.extractors.base import Extractor, Tagging, bare, candidate_pairs
from corpusql.functions.measures import f_measure
from corpusql.functions.staging import stage

SIDES = ("left", "middle", "right")
#: Unit seconds of comparing a distinct context with a pattern; tagging a thousand characters takes one
#: (3.3 against 48 microseconds, measured on one core).
COMPARISON = 0.07


@dataclass(frozen=True)
class WeightedPattern:
    ord: str
    vectors: tuple[tuple[tuple[str, float], ...], ...]  # unit vectors of left, middle, right
    confidence: float = 1.0


def unit(words) -> dict[str, float]:
    c = Counter(words)
    n = math.sqrt(sum(v * v for v in c.values()))
    return {w: v / n for w, v in c.items()} if n else {}


def similarity(a: list[dict], b: list[dict], weights) -> float:
    """Weighted sum of the sides' cosines; two empty sides agree."""
    total = 0.0
    for x, y, w in zip(a, b, weights):
        total += w * (sum(v * y.get(t, 0.0) for t, v in x.items()) if x or y else 1.0)
    return total


def cluster(contexts, tau: float, weights) -> list[tuple[str, list[dict]]]:
    """Single pass in the given order: a context joins the most similar centroid of its order, or opens one."""
    found: list[list] = []
    for ord_, sides, n in contexts:
        vec = [unit(s) for s in sides]
        best = max(((similarity(vec, c[1], weights), i) for i, c in enumerate(found) if c[0] == ord_), default=(0.0, -1))
        if best[0] >= tau:
            c = found[best[1]]
            for k in range(3):
                merged = {t: c[2] * c[1][k].get(t, 0.0) + n * vec[k].get(t, 0.0) for t in {*c[1][k], *vec[k]}}
                norm = math.sqrt(sum(v * v for v in merged.values())) or 1.0
                c[1][k] = {t: v / norm for t, v in merged.items()}
            c[2] += n
        else:
            found.append([ord_, vec, n])
    return [(c[0], c[1]) for c in found]


def scored_contexts(pairs: DataFrame, patterns, weights, tau: float) -> DataFrame:
    """ord, left, middle, right, pattern, sim: similar patterns of each distinct context.

    Distinct contexts are far fewer than pairs; the patterns go with the function.
    """
    known = [(p.ord, [dict(v) for v in p.vectors]) for p in patterns]

    def run(batches):
        import pyarrow as pa

        for b in batches:
            rows = []
            for r in b.to_pylist():
                vec = [unit(r[s]) for s in SIDES]
                for i, (ord_, sides) in enumerate(known):
                    if ord_ == r["ord"]:
                        sim = similarity(vec, sides, weights)
                        if sim >= tau:
                            rows.append({**r, "pattern": i, "sim": sim})
            yield pa.RecordBatch.from_pylist(
                rows,
                schema=pa.schema([("ord", pa.string()), *[(s, pa.list_(pa.string())) for s in SIDES], ("pattern", pa.int32()), ("sim", pa.float64())]),
            )

    distinct = pairs.select("ord", *SIDES).distinct()
    return distinct.mapInArrow(run, "ord string, left array<string>, middle array<string>, right array<string>, pattern int, sim double")


@dataclass(frozen=True)
class WeightedExtractor(Extractor):
    tagging: Tagging = None
    patterns: tuple[WeightedPattern, ...] = ()
    weights: tuple[float, float, float] = (0.2, 0.6, 0.2)
    tau_sim: float = 0.5
    tau_out: float = 0.0

    def score(self, pairs: DataFrame) -> DataFrame:
        """pairs with confidence: 1 - product over similar patterns of (1 - confidence * similarity)."""
        sims = scored_contexts(pairs, self.patterns, self.weights, self.tau_sim)
        conf = F.element_at(F.array(*[F.lit(p.confidence) for p in self.patterns] or [F.lit(0.0)]), F.col("pattern") + 1)
        miss = F.sum(F.log1p(-F.least(conf * F.col("sim"), F.lit(1 - 1e-9))))
        by_context = sims.groupBy("ord", *SIDES).agg(F.round(1 - F.exp(miss), 6).alias("confidence"))
        return pairs.join(by_context, ["ord", *SIDES])

    def apply(self, docs: DataFrame) -> DataFrame:
        got = self.score(candidate_pairs(docs, self.tagging)).where(F.col("confidence") >= self.tau_out)
        return got.select("doc_id", F.col("key").alias(self.key[0]), F.col("value").alias(self.attrs[0]), "confidence")


def train_weighted(
    train: DataFrame, seeds: DataFrame, relation, tagging: Tagging, rounds: int = 2, tau_sim: float = 0.6, tau_conf: float = 0.6,
    weights=(0.2, 0.6, 0.2),
) -> WeightedExtractor:
    """seeds(key, value). Each round clusters the contexts of accepted tuples into patterns, rates them and accepts anew.

    A key has one accepted value beyond its seeds, the most confident and then most frequent one, so that a
    pattern is rated down by values that contradict it.
    """
    pairs = stage(candidate_pairs(train, tagging).withColumn("_k", bare(F.col("key"), tagging.stem)), "pairs")
    given = stage(seeds.select(F.col("key").alias("_k"), "value").distinct(), "accepted")
    accepted = given
    base = WeightedExtractor("boot_weighted", relation.name, relation.key, relation.attrs, 2.0, tagging, (), tuple(weights), tau_sim)
    for _ in range(rounds):
        seen = (
            pairs.join(F.broadcast(accepted), ["_k", "value"], "left_semi").groupBy("ord", *SIDES).agg(F.count(F.lit(1)).alias("n"))
            .orderBy(F.desc("n"), F.xxhash64("ord", *SIDES))
        )
        # Contexts stream through the driver; only the clusters are held.
        groups = cluster(((r["ord"], [r[s] for s in SIDES], r["n"]) for r in seen.toLocalIterator()), tau_sim, weights)
        if not groups:
            break
        patterns = tuple(WeightedPattern(o, tuple(tuple(sorted(d.items())) for d in v)) for o, v in groups)
        sims = scored_contexts(pairs, patterns, weights, tau_sim)
        truth = accepted.select("_k", F.col("value").alias("known"))
        hits = sims.join(pairs, ["ord", *SIDES]).join(F.broadcast(truth), "_k")
        rated = hits.groupBy("pattern", "_k", "value").agg(F.max((F.col("known") == F.col("value")).cast("int")).alias("ok"), F.count(F.lit(1)).alias("n"))
        counts = {r["pattern"]: (r["pos"], r["all"]) for r in rated.groupBy("pattern").agg(F.sum("ok").alias("pos"), F.count(F.lit(1)).alias("all")).collect()}
        patterns = tuple(
            replace(p, confidence=counts[i][0] / counts[i][1] if counts.get(i) and counts[i][1] else 0.0) for i, p in enumerate(patterns)
        )
        base = replace(base, patterns=patterns)
        votes = base.score(pairs).groupBy("_k", "value").agg(F.max("confidence").alias("c"), F.count(F.lit(1)).alias("n")).where(F.col("c") >= tau_conf)
        best = votes.groupBy("_k").agg(F.max_by("value", F.struct("c", "n", "value")).alias("value"))
        new = stage(given.union(best.join(given.select("_k"), "_k", "left_anti")), "accepted")
        if new.count() == accepted.count():
            break
        accepted = new
    return base


def contexts_per_kilo(train: DataFrame, pairs: DataFrame) -> dict[str, float]:
    """Distinct contexts of each order per thousand characters of the training documents."""
    kilo = (train.agg(F.sum(F.length("text")).alias("n")).first()["n"] or 0) / 1e3
    return {r["ord"]: r["count"] / max(kilo, 1.0) for r in pairs.select("ord", *SIDES).distinct().groupBy("ord").count().collect()}


def tune(base: WeightedExtractor, train: DataFrame, truth: DataFrame, sims=(0.3, 0.5, 0.7), floors=(0.0, 0.7, 0.9), min_recall=0.05, min_precision=0.2):
    """The three versions by maximal precision, recall and F-measure on training documents.

    truth(key, value). For each similarity bound and each least confidence of patterns one extraction keeps
    the confidences; a cumulative count by falling confidence gives precision and recall at every output
    bound at once. A version's cost follows from the comparisons that its patterns make on the training
    documents; without these it is the cost of base.
    """
    stem = [base.tagging.stem] if base.tagging else []
    pairs = stage(candidate_pairs(train, base.tagging).withColumn("_k", bare(F.col("key"), *stem)), "pairs")
    n_true = pairs.select("_k", "value").distinct().join(F.broadcast(truth.select(F.col("key").alias("_k"), "value")), ["_k", "value"], "left_semi").count()
    rank = {
        "precise": lambda x: (x[3] >= min_recall, x[2], x[3], -x[0], -len(x[4])),
        "complete": lambda x: (x[2] >= min_precision, x[3], x[2], -x[0], -len(x[4])),
        "balanced": lambda x: (f_measure(x[2], x[3]), x[2], -x[0], -len(x[4])),
    }
    kept = {tuple(p for p in base.patterns if p.confidence >= f) for f in floors}
    pick = {}
    for s, patterns in product(sims, sorted((k for k in kept if k or not base.patterns), key=len)):
        ex = replace(base, tau_sim=s, patterns=patterns)
        tuples = ex.score(pairs).groupBy("_k", "value").agg(F.max("confidence").alias("c"))
        flagged = tuples.join(F.broadcast(truth.select(F.col("key").alias("_k"), "value", F.lit(1).alias("ok"))), ["_k", "value"], "left")
        levels = flagged.groupBy("c").agg(F.count(F.lit(1)).alias("n"), F.sum(F.coalesce("ok", F.lit(0))).alias("good")).orderBy(F.desc("c"))
        n = good = 0
        for r in levels.toLocalIterator():  # every level; only the best points are held
            n, good = n + r["n"], good + r["good"]
            x = (s, float(r["c"]), good / n, good / n_true if n_true else 0.0, patterns)
            for name, key in rank.items():
                if name not in pick or key(x) > key(pick[name]):
                    pick[name] = x
    if not pick:
        pick = dict.fromkeys(rank, (base.tau_sim, 0.0, 0.0, 0.0, base.patterns))
    density = contexts_per_kilo(train, pairs) if train is not None else {}
    return {
        f"boot_weighted_{n}": replace(
            base, name=f"boot_weighted_{n}", tau_sim=s, tau_out=c, patterns=patterns,
            cost=1.0 + COMPARISON * sum(density.get(p.ord, 0.0) for p in patterns) if train is not None else base.cost,
        )
        for n, (s, c, _, _, patterns) in pick.items()
    }
