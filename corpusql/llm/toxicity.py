"""Toxicity by class-conditional Kneser-Ney models of word forms.

Two character models, one of toxic and one of ordinary documents, estimate each word form; both back
off to one set of shared continuation counts, so that an expression that neither class has seen says
nothing. As the shared part cancels in the ratio, a scorer needs two tables only: the log ratio of
each seen n-gram, and that of the back-off weights of each seen context.

A document's evidence is the difference of its log-likelihoods by letter over the whole text, the
likelihood ratio of one toxic expression at an unknown place, and the log ratios of its strongest
expressions, both normalised by the number of distinct words; a logistic curve, fitted on labelled rows
kept out of the counts, turns it into a score. Counts and curve use labelled rows of folds other than 0 only, at most `max_rows` of
each class, chosen by a hash of the id. Every document is scored over its whole text.

Defined cases: null, empty or wordless texts have no evidence and get the curve's value at zero;
labels without document, or with null, are ignored; a document labelled twice counts as toxic if one
label says so; without labels of both classes every score is 0; an empty table gives an empty result.
"""

from __future__ import annotations

import heapq
import math
import re
from collections import Counter, defaultdict
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpusql.llm.common import fold

LETTERS = re.compile(r"[^\W\d_]+")


@dataclass(frozen=True)
class ToxicParams:
    order: int = 4
    strongest: int = 4  # expressions whose evidence is summed
    discount: float = 0.75
    single: float = 0.9  # discount of what a class has seen in one document only
    folds: int = 5
    held_out: int = 0
    curve_fold: int = 1
    max_rows: int = 10_000  # labelled rows of each class for the counts, and as many for the curve
    cache: int = 300_000


def grams(word: str, order: int) -> list[str]:
    """For each letter of ^word$ after the first, the letters up to it, order at most."""
    p = f"^{word}$"
    return [p[max(0, i - order + 1) : i + 1] for i in range(1, len(p))]


def count_grams(labelled: DataFrame, params: ToxicParams) -> DataFrame:
    """gram, ordinary, toxic: in how many word forms of how many documents; by task, then summed."""
    order = params.order

    def run(batches):
        import pyarrow as pa

        for b in batches:
            total: dict[str, list[int]] = defaultdict(lambda: [0, 0])
            forms: dict[str, list[int]] = defaultdict(lambda: [0, 0])
            for text, toxic in zip(b.column("text"), b.column("toxic").to_pylist()):
                for w in set(LETTERS.findall((text.as_py() or "").lower())):
                    forms[w][toxic] += 1
            for w, (a, t) in forms.items():
                for g in grams(w, order):
                    x = total[g]
                    x[0] += a
                    x[1] += t
            yield pa.RecordBatch.from_pydict(
                {
                    "gram": pa.array(total, pa.string()),
                    "ordinary": pa.array([x[0] for x in total.values()], pa.int64()),
                    "toxic": pa.array([x[1] for x in total.values()], pa.int64()),
                }
            )

    parts = labelled.select("text", "toxic").mapInArrow(run, "gram string, ordinary long, toxic long")
    return parts.groupBy("gram").agg(F.sum("ordinary").alias("ordinary"), F.sum("toxic").alias("toxic"))


def tables(rows, params: ToxicParams) -> tuple[dict[str, float], dict[str, float]]:
    """Log ratios toxic : ordinary of seen n-grams, and of the back-off weights of seen contexts."""
    d = params.discount
    cut = lambda c: max(c - d, 0) if c > 1 else max(c - params.single, 0)  # noqa: E731  a class count less its discount
    low: dict[int, dict[str, int]] = {}
    current = [r[0] for r in rows]
    for k in range(params.order - 1, 0, -1):  # shared continuation counts: in how many longer n-grams
        c: dict[str, int] = defaultdict(int)
        for g in current:
            if len(g) > 1:
                c[g[1:]] += 1
        low[k] = c
        current = list(c)
    totals = {}
    for k, c in low.items():
        n, types = defaultdict(int), defaultdict(int)
        for g, v in c.items():
            n[g[:-1]] += v
            types[g[:-1]] += 1
        totals[k] = (n, types)

    def shared(g: str, k: int) -> float:
        p = 1 / 1000
        for level in range(1, k + 1):  # from the shortest context up
            tail = g[-level:]
            if len(tail) < level:
                break
            n, types = totals[level]
            seen = n.get(tail[:-1], 0)
            if seen:
                p = max(low[level].get(tail, 0) - d, 0) / seen + d * types[tail[:-1]] / seen * p
        return p

    n = [defaultdict(int), defaultdict(int)]
    taken = [defaultdict(float), defaultdict(float)]
    for g, *c in rows:
        for y in (0, 1):
            if c[y]:
                n[y][g[:-1]] += c[y]
                taken[y][g[:-1]] += c[y] - cut(c[y])

    def back(h: str, y: int) -> float:
        return taken[y][h] / n[y][h] if n[y].get(h) else 1.0

    seen = {}
    for g, *c in rows:
        h, p = g[:-1], shared(g, min(len(g), params.order) - 1 or 1)
        both = [(cut(c[y]) / n[y][h] if n[y].get(h) else 0.0) + back(h, y) * p for y in (0, 1)]
        seen[g] = math.log(both[1] / both[0])
    contexts = {h: math.log(back(h, 1) / back(h, 0)) for h in {*n[0], *n[1]}}
    return seen, contexts


class Scorer:
    """Evidence of texts: log ratio by letter; log of the mean ratio of distinct words, as if one of them, at
    an unknown place, came from the other class; sum of the few strongest log ratios; log of the number of
    distinct words, by which the strongest of ordinary words rise."""

    def __init__(self, seen, contexts, params: ToxicParams):
        self.seen, self.contexts, self.params, self.known = seen, contexts, params, {}

    def word(self, w: str) -> float:
        value = 0.0
        for g in grams(w, self.params.order):
            x = self.seen.get(g)
            value += self.contexts.get(g[:-1], 0.0) if x is None else x
        return value

    def evidence(self, text: str | None) -> tuple[float, float, float, float]:
        known, total, letters, values = self.known, 0.0, 0, []
        for w, n in Counter(LETTERS.findall((text or "").lower())).items():
            v = known.get(w)
            if v is None:
                v = known[w] = self.word(w)
            total += n * v
            letters += n * len(w)
            values.append(v)
        if len(known) > self.params.cache:
            known.clear()
        if not values:
            return 0.0, 0.0, 0.0, 0.0
        top = heapq.nlargest(self.params.strongest, values)
        mean = top[0] + math.log(sum(math.exp(v - top[0]) for v in values) / len(values))
        return total / letters, mean, float(sum(v for v in top if v > 0)), math.log(len(values))


def fit_curve(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ridge logistic regression by Newton steps: weights (last: constant), means, deviations."""
    mean, dev = x.mean(0), x.std(0) + 1e-9
    z = np.c_[(x - mean) / dev, np.ones(len(x))]
    w, ridge = np.zeros(z.shape[1]), np.diag([1e-1] * x.shape[1] + [1e-9])
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        step = np.linalg.solve((z * (p * (1 - p))[:, None]).T @ z + ridge, z.T @ (p - y) + ridge @ w)
        w = w - step
        if abs(step).max() < 1e-8:
            break
    return w, mean, dev


def labelled_sample(docs: DataFrame, labels: DataFrame, params: ToxicParams, part: str) -> DataFrame:
    """text, toxic of at most max_rows documents of each class, by a hash of the id.

    Parts: curve (its fold), counts (the other training folds), all (every training fold).
    """
    k = fold(F.col("doc_id"), params.folds)
    mine = {"curve": k == params.curve_fold, "counts": (k != params.curve_fold) & (k != params.held_out), "all": k != params.held_out}[part]
    one = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & mine).groupBy("doc_id").agg(
        F.max((F.col("toxic") == 1).cast("int")).alias("toxic")
    )
    ids = [one.where(F.col("toxic") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(params.max_rows) for y in (0, 1)]
    return docs.select("doc_id", "text").join(F.broadcast(ids[0].union(ids[1])), "doc_id").select("text", "toxic")


def count_tables(docs: DataFrame, labels: DataFrame, params: ToxicParams, part: str):
    """Broadcast (seen, contexts) of one part of the labelled rows, or None if it lacks a class."""
    counts = count_grams(labelled_sample(docs, labels, params, part), params)
    rows = sorted(tuple(r) for r in counts.collect())  # as many as the bounded sample's letters allow
    if not any(r[1] for r in rows) or not any(r[2] for r in rows):
        return None
    return docs.sparkSession.sparkContext.broadcast(tables(rows, params))


def train(docs: DataFrame, labels: DataFrame, params: ToxicParams = ToxicParams()):
    """(tables, curve), or None if one class has no labelled row."""
    part, got = count_tables(docs, labels, params, "counts"), []
    if part is not None:
        rows = evidence(labelled_sample(docs, labels, params, "curve"), "toxic", "int", part, params).collect()
        got = np.array([(*r["evidence"], r["toxic"]) for r in rows])
    if not len(got) or len(set(got[:, -1])) < 2:  # no curve rows: a fixed curve, half at 8 nats
        curve = (np.array([0.0, 0.0, 1.0, 0.0, 0.0]), np.array([0.0, 0.0, 8.0, 0.0]), np.ones(4))
    else:
        curve = fit_curve(got[:, :-1], got[:, -1])
    if part is not None:
        part.unpersist()
    model = count_tables(docs, labels, params, "all")
    return None if model is None else (model, curve)


def evidence(docs: DataFrame, key: str, kind: str, model, params: ToxicParams) -> DataFrame:
    def run(batches):
        import pyarrow as pa

        scorer = Scorer(*model.value, params)
        for b in batches:
            rows = [scorer.evidence(t.as_py()) for t in b.column("text")]
            yield pa.RecordBatch.from_arrays([b.column(key), pa.array(rows, pa.list_(pa.float64()))], [key, "evidence"])

    return docs.select(key, "text").mapInArrow(run, f"{key} {kind}, evidence array<double>")


def score(docs: DataFrame, labels: DataFrame, params: ToxicParams = ToxicParams()) -> DataFrame:
    """doc_id, held_out, score, predicted, strongest: one row per row of docs."""
    held = (fold(F.col("doc_id"), params.folds) == params.held_out).alias("held_out")
    trained = train(docs, labels, params)
    if trained is None:
        zero = F.lit(0.0)
        return docs.select("doc_id", held, zero.alias("score"), F.lit(0).alias("predicted"), zero.alias("strongest"))
    model, (w, mean, dev) = trained
    z = F.lit(float(w[-1]))
    for i in range(4):
        z = z + (F.get("evidence", F.lit(i)) - float(mean[i])) / float(dev[i]) * float(w[i])
    p = 1 / (1 + F.exp(-z))
    out = evidence(docs, "doc_id", "long", model, params)
    return out.select(
        "doc_id", held, p.alias("score"), (p >= 0.5).cast("int").alias("predicted"), F.get("evidence", F.lit(2)).alias("strongest")
    )
