"""Sequential sampling: nested hash-ordered batches until the means are known well enough."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpusql.functions.measures import z_quantile


@dataclass(frozen=True)
class SampleParams:
    confidence: float = 0.95
    rel_err: float = 0.1
    cap: float = 0.05  # share of the stratum at most, but for min_n
    min_n: int = 30
    max_docs: int = 100_000  # absolute bound: a share of a huge collection is far too much
    seed: int = 17


def hash_order(params: SampleParams, doc_id: str = "doc_id") -> Column:
    return F.xxhash64(F.col(doc_id), F.lit(params.seed))


def first_in_order(ids: DataFrame, n: int, params: SampleParams) -> DataFrame:
    """The first n ids by hash; larger n hold smaller ones, so batches are nested and repeatable."""
    return ids.orderBy(hash_order(params), "doc_id").limit(n)


def enough(count: int, mean: float, sd: float, population: int, params: SampleParams) -> bool:
    """Half width of the confidence interval, with finite-population factor, within rel_err of the mean."""
    if count >= population:
        return True
    if count < 2:
        return False
    z = z_quantile(0.5 + params.confidence / 2)
    half = z * sd / math.sqrt(count) * math.sqrt(max(0.0, 1 - count / population))
    return half <= params.rel_err * abs(mean)


def limit_of(population: int, params: SampleParams) -> int:
    return min(population, max(params.min_n, min(math.ceil(params.cap * population), params.max_docs)))


@dataclass(frozen=True)
class Sampled:
    n: int
    converged: bool
    means: dict[str, float]


def sequential_sample(population: int, measure, params: SampleParams = SampleParams()) -> Sampled:
    """measure(n) gives {statistic: (mean, sd)} over the first n documents; n doubles until all pass or the cap ends it."""
    most = limit_of(population, params)
    n = min(params.min_n, most)
    while True:
        got = measure(n) if n else {}
        ok = all(enough(n, m, sd, population, params) for m, sd in got.values())
        if ok or n >= most:
            return Sampled(n, ok, {k: m for k, (m, _) in got.items()})
        n = min(2 * n, most)


def dataframe_measure(ids: DataFrame, values: DataFrame, stats: list[str], params: SampleParams):
    """A measure for sequential_sample: values(doc_id, stats) over hash-ordered ids."""
    def measure(n: int):
        row = first_in_order(ids, n, params).join(values, "doc_id").agg(
            *[F.avg(s).alias(f"{s}_m") for s in stats], *[F.coalesce(F.stddev_samp(s), F.lit(0.0)).alias(f"{s}_s") for s in stats]
        ).first()
        return {s: (row[f"{s}_m"] or 0.0, row[f"{s}_s"] or 0.0) for s in stats}

    return measure
