"""Bootstrapping of literal-context patterns."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpusql.extractors.base import Extractor, Tagging, bare, candidate_pairs
from corpusql.functions.staging import stage

MAX_PATTERNS = 500


@dataclass(frozen=True)
class LiteralPattern:
    """Exact middle, with the end of the left and the start of the right context that all its sources share."""

    ord: str
    middle: tuple[str, ...]
    left: tuple[str, ...]
    right: tuple[str, ...]
    support: int


@dataclass(frozen=True)
class LiteralExtractor(Extractor):
    tagging: Tagging = None
    patterns: tuple[LiteralPattern, ...] = ()

    def match(self, pairs: DataFrame) -> DataFrame:
        return match_patterns(pairs, self.patterns)

    def apply(self, docs: DataFrame) -> DataFrame:
        hit = self.match(candidate_pairs(docs, self.tagging))
        return hit.select("doc_id", F.col("key").alias(self.key[0]), F.col("value").alias(self.attrs[0]), F.lit(1.0).alias("confidence"))


def _words(ws) -> str:
    return " ".join(ws)


def match_patterns(pairs: DataFrame, patterns) -> DataFrame:
    """Pairs whose contexts fit a pattern; patterns are at most MAX_PATTERNS, so they are literals of the plan."""
    ok = F.lit(False)
    for p in patterns:
        one = (F.col("ord") == p.ord) & (F.array_join("middle", " ") == _words(p.middle))
        if p.left:
            one &= F.array_join(F.slice("left", -len(p.left), len(p.left)), " ") == _words(p.left) if len(p.left) == 1 else (
                (F.size("left") >= len(p.left)) & (F.array_join(F.slice("left", F.greatest(F.size("left") - len(p.left), F.lit(0)) + 1, F.lit(len(p.left))), " ") == _words(p.left))
            )
        if p.right:
            one &= F.array_join(F.slice("right", 1, len(p.right)), " ") == _words(p.right)
        ok = ok | one
    return pairs.where(ok)


def induce(pairs: DataFrame, accepted: DataFrame, min_support: int, specificity: float, stem: str = "") -> list[LiteralPattern]:
    """Patterns from the contexts of accepted tuples, grouped by order and exact middle."""
    known = pairs.withColumn("_k", bare(F.col("key"), stem)).join(F.broadcast(accepted), ["_k", "value"], "left_semi")
    got = known.groupBy("ord", F.array_join("middle", " ").alias("m")).agg(
        F.count_distinct("_k", "value").alias("support"),
        F.first("middle").alias("middle"),
        # Shared context, token by token from the pair outwards: equal if the least is the greatest.
        *[F.min(F.get("left", F.size("left") - i - 1)).alias(f"l{i}") for i in range(3)],
        *[F.max(F.coalesce(F.get("left", F.size("left") - i - 1), F.lit(""))).alias(f"lx{i}") for i in range(3)],
        *[F.min(F.coalesce(F.get("right", F.lit(i)), F.lit(""))).alias(f"r{i}") for i in range(3)],
        *[F.max(F.coalesce(F.get("right", F.lit(i)), F.lit(""))).alias(f"rx{i}") for i in range(3)],
        *[F.min(F.coalesce(F.get("left", F.size("left") - i - 1), F.lit(""))).alias(f"ln{i}") for i in range(3)],
    ).where(F.col("support") >= min_support).orderBy(F.desc("support"), "ord", "m").limit(MAX_PATTERNS).collect()
    out = []
    for r in got:
        left, right = [], []
        for i in range(3):
            if not r[f"ln{i}"] or r[f"ln{i}"] != r[f"lx{i}"]:
                break
            left.insert(0, r[f"ln{i}"])
        for i in range(3):
            if not r[f"r{i}"] or r[f"r{i}"] != r[f"rx{i}"]:
                break
            right.append(r[f"r{i}"])
        size = sum(map(len, [*left, *r["middle"], *right]))
        if size * math.log2(1 + r["support"]) >= specificity:
            out.append(LiteralPattern(r["ord"], tuple(r["middle"]), tuple(left), tuple(right), int(r["support"])))
    return out


def train_literal(
    train: DataFrame, seeds: DataFrame, relation, tagging: Tagging, rounds: int = 3, min_support: int = 3, specificity: float = 20.0
) -> LiteralExtractor:
    """seeds(key, value): bare keys with values. Rounds end early when no new tuple is accepted."""
    pairs = stage(candidate_pairs(train, tagging), "pairs")
    accepted = stage(seeds.select(F.col("key").alias("_k"), "value").distinct(), "accepted")
    n, patterns = accepted.count(), []
    for _ in range(rounds):
        patterns = induce(pairs, accepted, min_support, specificity, tagging.stem)
        if not patterns:
            break
        new = match_patterns(pairs, patterns).select(bare(F.col("key"), tagging.stem).alias("_k"), "value")
        accepted = stage(accepted.union(new).distinct(), "accepted")
        if (m := accepted.count()) == n:
            break
        n = m
    return LiteralExtractor("boot_literal", relation.name, relation.key, relation.attrs, 1.0, tagging, tuple(patterns))
