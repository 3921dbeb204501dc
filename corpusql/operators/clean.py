"""Cleaning: reconciliation of key strings by similarity, canonical names, majority votes."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W

from corpusql.functions.staging import bounded, stage
from corpusql.functions.text import tokens

JOINT = "\u001f"  # between the attributes of a key of several


@dataclass(frozen=True)
class CleaningOptions:
    reconcile: bool = True
    vote: bool = True
    threshold: float = 0.9
    scheme: str = "word"
    rule: str = "longest"
    resolver: str = "majority"


def surface_of(key: tuple[str, ...]) -> Column:
    return F.concat_ws(JOINT, *key) if len(key) > 1 else F.col(key[0])


def pool_keys(raws: list[DataFrame], key: tuple[str, ...]) -> DataFrame:
    """surface: the distinct key strings of all extracted relations together."""
    each = [r.select(surface_of(key).alias("surface")).where(F.col("surface").isNotNull()) for r in raws]
    return reduce(DataFrame.union, each).distinct()


def features(keys: DataFrame, scheme: str = "word", q: int = 3) -> DataFrame:
    """surface, token, tf: words, or q-grams of the lower-cased string with padded ends."""
    if scheme == "word":
        parts = tokens(F.col("surface"))
    else:
        padded = F.concat(F.lit("#" * (q - 1)), F.lower("surface"), F.lit("#" * (q - 1)))
        parts = F.transform(F.sequence(F.lit(1), F.length(padded) - (q - 1)), lambda i: F.substring(padded, i, F.lit(q)))
    return keys.select("surface", F.explode(parts).alias("token")).groupBy("surface", "token").agg(F.count(F.lit(1)).alias("tf"))


def weights(keys: DataFrame, scheme: str = "word") -> DataFrame:
    """surface, token, w: unit vectors of term frequency times unsmoothed inverse document frequency."""
    f = features(keys, scheme)
    u = keys.count()
    df = f.groupBy("token").agg(F.count(F.lit(1)).alias("df"))
    raw = f.join(df, "token").select("surface", "token", "df", (F.col("tf") * F.log(F.lit(float(u)) / F.col("df"))).alias("x"))
    norm = F.sqrt(F.sum(F.col("x") * F.col("x")).over(W.Window.partitionBy("surface")))
    return raw.withColumn("norm", norm).where("norm > 0").select("surface", "token", "df", (F.col("x") / F.col("norm")).alias("w"))


def prefixes(vec: DataFrame, threshold: float) -> DataFrame:
    """surface, token: the rarest tokens up to where the rest alone can no longer reach the threshold.

    Tokens follow one global order, so two similar surfaces share a token of both prefixes.
    """
    rest = W.Window.partitionBy("surface").orderBy("df", "token").rowsBetween(0, W.Window.unboundedFollowing)
    return vec.withColumn("rest", F.sqrt(F.sum(F.col("w") * F.col("w")).over(rest))).where(
        F.col("rest") >= threshold - 1e-12
    ).select("surface", "token")


def similar_keys(keys: DataFrame, threshold: float = 0.9, scheme: str = "word") -> DataFrame:
    """a, b, sim with a < b: pairs of surfaces at or above the threshold.

    Schemes: word and qgram (cosine of tf-idf vectors), jaccard (of words), edit (normalised distance).
    Candidates come from equal prefix tokens; no pairing of all with all.
    """
    if scheme in ("word", "qgram"):
        vec = stage(weights(keys, scheme), "vectors")
        p = prefixes(vec, threshold)
        cand = _meet(p)
        x = cand.join(vec.select(F.col("surface").alias("a"), "token", F.col("w").alias("wa")), "a")
        y = x.join(vec.select(F.col("surface").alias("b"), "token", F.col("w").alias("wb")), ["b", "token"])
        return y.groupBy("a", "b").agg(F.sum(F.col("wa") * F.col("wb")).alias("sim")).where(F.col("sim") >= threshold - 1e-12)
    f = features(keys, "word" if scheme == "jaccard" else "qgram")
    df = f.groupBy("token").agg(F.count(F.lit(1)).alias("df"))
    f = stage(f.join(df, "token").select("surface", "token", "df"), "features")
    n = F.count(F.lit(1)).over(W.Window.partitionBy("surface"))
    rank = F.row_number().over(W.Window.partitionBy("surface").orderBy("df", "token"))
    if scheme == "jaccard":  # a share of n tokens: the first n - ceil(t n) + 1 must hold a shared one
        p = f.withColumns({"n": n, "r": rank}).where(F.col("r") <= F.col("n") - F.ceil(threshold * F.col("n") - 1e-9) + 1)
        cand = _meet(p.select("surface", "token"))
        sets = f.groupBy("surface").agg(F.collect_set("token").alias("s"))
        both = cand.join(sets.select(F.col("surface").alias("a"), F.col("s").alias("sa")), "a").join(
            sets.select(F.col("surface").alias("b"), F.col("s").alias("sb")), "b"
        )
        sim = F.size(F.array_intersect("sa", "sb")) / F.size(F.array_union("sa", "sb"))
    elif scheme == "edit":  # d edits spoil at most 3 d of the 3-grams of the longer string
        longest = F.length("surface")
        spoiled = 3 * F.floor((1 - threshold) * longest / threshold + 1e-9) + 1
        p = f.withColumn("r", rank).where(F.col("r") <= spoiled)
        both = _meet(p.select("surface", "token"))
        sim = 1 - F.levenshtein(F.lower("a"), F.lower("b")) / F.greatest(F.length("a"), F.length("b"))
    else:
        raise ValueError(f"unknown scheme {scheme}")
    return both.withColumn("sim", sim).where(F.col("sim") >= threshold - 1e-12).select("a", "b", "sim")


def _meet(p: DataFrame) -> DataFrame:
    a, b = p.select(F.col("surface").alias("a"), "token"), p.select(F.col("surface").alias("b"), "token")
    return a.join(b, "token").where("a < b").select("a", "b").distinct()


def entity_groups(pairs: DataFrame, max_rounds: int = 50) -> DataFrame:
    """surface, root: transitive closure by least labels with pointer jumping; raises if it does not end."""
    arcs = stage(pairs.select("a", "b").union(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "arcs")
    lab = stage(arcs.groupBy(F.col("a").alias("surface")).agg(F.least(F.min("b"), F.first("a")).alias("root")), "roots")
    for _ in range(max_rounds):
        near = arcs.join(lab.select(F.col("surface").alias("b"), "root"), "b").groupBy(F.col("a").alias("surface")).agg(F.min("root").alias("near"))
        new = lab.join(near, "surface").select("surface", F.col("root").alias("old"), F.least("root", "near").alias("root"))
        hop = lab.select(F.col("surface").alias("root"), F.col("root").alias("beyond"))
        new = stage(new.join(hop, "root", "left").select("surface", "old", F.least("root", F.coalesce("beyond", "root")).alias("root")), "roots")
        lab = new.select("surface", "root")
        if not new.where("root < old").limit(1).count():
            return lab
    raise RuntimeError(f"groups still change after {max_rounds} rounds")


def canonicalize(groups: DataFrame, rule: str = "longest", frequency: DataFrame | None = None) -> DataFrame:
    """surface, canonical: the longest string of each group (ties: the smallest), or another rule.

    Rules: longest, shortest, first (by name), frequent (needs frequency(surface, n)).
    """
    order = {
        "longest": F.struct(-F.length("surface"), F.col("surface")),
        "shortest": F.struct(F.length("surface"), F.col("surface")),
        "first": F.struct(F.col("surface")),
    }
    g = groups
    if rule == "frequent":
        g = groups.join(frequency, "surface", "left")
        best = F.struct(-F.coalesce("n", F.lit(0)), F.col("surface"))
    else:
        best = order[rule]
    names = g.groupBy("root").agg(F.min_by("surface", best).alias("canonical"))
    return groups.join(names, "root").select("surface", "canonical")


def rewrite_keys(raw: DataFrame, canon: DataFrame, key: tuple[str, ...]) -> DataFrame:
    """raw with each key replaced by its group's canonical name; keys without a group stay."""
    named = raw.withColumn("surface", surface_of(key)).join(bounded(canon), "surface", "left")
    value = F.coalesce("canonical", "surface")
    if len(key) == 1:
        return named.withColumn(key[0], value).drop("surface", "canonical")
    parts = F.split(value, JOINT)
    return named.withColumns({k: parts[i] for i, k in enumerate(key)}).drop("surface", "canonical")


def vote(raw: DataFrame, key: tuple[str, ...], attrs: tuple[str, ...], resolver: str = "majority") -> DataFrame:
    """One row per key: for each attribute on its own the most frequent value, ties to the smallest.

    Resolvers: majority, confidence_sum (summed confidences), any (the smallest value).
    """
    weight = {"majority": F.count(F.lit(1)).cast("double"), "any": F.lit(0.0)}.get(resolver)
    if resolver == "confidence_sum":
        weight = F.round(F.sum("confidence"), 9)
    if weight is None:
        raise ValueError(f"unknown resolver {resolver}")
    out = None
    for a in attrs:
        counted = raw.groupBy(*key, a).agg(weight.alias("_n"))
        one = counted.groupBy(*key).agg(F.min_by(a, F.struct(-F.col("_n"), F.col(a))).alias(a))
        out = one if out is None else out.join(one, list(key), "full_outer")
    return out


def clean(raws: dict[str, DataFrame], key, attrs: dict[str, tuple[str, ...]], options: CleaningOptions = CleaningOptions()):
    """(relations after cleaning, groups' canonical names or None); raws should be staged."""
    canon = None
    if options.reconcile:
        pairs = stage(similar_keys(stage(pool_keys(list(raws.values()), key), "surfaces"), options.threshold, options.scheme), "pairs")
        canon = stage(canonicalize(entity_groups(pairs), options.rule), "canon")
        raws = {n: rewrite_keys(r, canon, key) for n, r in raws.items()}
    if options.vote:
        return {n: vote(r, key, attrs[n], options.resolver) for n, r in raws.items()}, canon
    return {n: r.select(*key, *attrs[n]).distinct() for n, r in raws.items()}, canon
