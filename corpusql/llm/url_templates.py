"""URL filters: fixed rules first, then a tree of path templates per host.

Paths are counted per host. Level by level, a segment stays literal only if it has its share of the
visits of its node, otherwise it becomes a wildcard; literal siblings whose labelled rates do not
differ significantly are merged into the wildcard as well. Labels are the verdicts of the rules on
the pages that they cover. A template is rejected if its smoothed share of blocked pages is high. The
prior of that share is the rate of the path's template in a tree over all hosts, corrected by what the
labelled pages of the host's parent domains show beyond it, so that hosts without labels are judged.

Defined cases: a null url, or one without "://", has an empty host and path and is allowed; pages whose
template has too few labels on all hosts are allowed; repeated rows are judged one by one; an empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpusql.llm.common import bounded, lower_ascii, stage

#: Verdict, host, path prefix.
RULES = (
    ("block", "net", "/"),
    ("allow", "example.net", "/en/"),
    ("block", "example.com", "/de/"),
    ("allow", "org", "/fr/"),
)


@dataclass(frozen=True)
class TreeParams:
    depth: int = 4
    min_visits: int = 5
    min_share: float = 0.02
    z: float = 1.96
    prior_weight: float = 4.0
    min_labelled: int = 5
    reject_purity: float = 0.8
    domains: int = 3  # labels of the longest parent domain; the whole host has its own tree


def host_path(url: Column) -> tuple[Column, Column]:
    whole = r"(?s)^.*?://([^/?#]*)([^?#]*)"
    text = F.coalesce(url, F.lit(""))
    return lower_ascii(F.regexp_extract(text, whole, 1)), F.regexp_extract(text, whole, 2)


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest fitting rule and its verdict; null where none fits."""
    ordered = sorted(rules, key=lambda r: (-len(r[1] + r[2]), r[1], r[2]))
    fits = [((host == h) | host.endswith("." + h)) & path.startswith(p) for _, h, p in ordered]
    name = F.coalesce(*[F.when(f, F.lit(h + p)) for f, (_, h, p) in zip(fits, ordered)], F.lit(None).cast("string"))
    verdict = F.coalesce(*[F.when(f, F.lit(v)) for f, (v, _, _) in zip(fits, ordered)], F.lit(None).cast("string"))
    return name, verdict


def template_tree(paths: DataFrame, params: TreeParams = TreeParams()) -> DataFrame:
    """paths(host, path, n, blocked, allowed, ...) with the template of each (host, path); other columns are carried along."""
    given = paths.columns
    segs = F.filter(F.split("path", "/"), lambda s: s != "")
    level = paths.withColumn("prefix", F.lit(""))
    for k in range(params.depth):
        # A level's plan holds the level before three times: unless that is staged, the driver plans 3 ** depth copies.
        level = (stage(level, "level") if k else level).withColumn("seg", F.get(segs, F.lit(k)))
        kids = (
            level.where(F.col("seg").isNotNull())
            .groupBy("host", "prefix", "seg")
            .agg(F.sum("n").alias("kn"), F.sum("blocked").alias("kb"), F.sum("allowed").alias("ka"))
        )
        nodes = kids.groupBy("host", "prefix").agg(
            F.sum("kn").alias("nn"), F.sum("kb").alias("nb"), F.sum("ka").alias("na")
        )
        frequent = kids.join(nodes, ["host", "prefix"]).where(
            (F.col("kn") >= params.min_visits) & (F.col("kn") >= params.min_share * F.col("nn"))
        )
        # A literal branch is merged if its labelled rate is like that of its labelled siblings.
        k_n, rest = F.col("kb") + F.col("ka"), F.col("nb") + F.col("na") - F.col("kb") - F.col("ka")
        p, q = F.try_divide("kb", k_n), F.try_divide(F.col("nb") - F.col("kb"), rest)
        pooled = F.try_divide("nb", F.col("nb") + F.col("na"))
        err = F.sqrt(pooled * (1 - pooled) * (F.try_divide(F.lit(1), k_n) + F.try_divide(F.lit(1), rest)))
        alike = (k_n > 0) & (rest > 0) & (F.abs(p - q) <= params.z * err)
        literal = frequent.where(~F.coalesce(alike, F.lit(False))).select("host", "prefix", "seg", F.lit(1).alias("lit"))
        level = level.join(literal, ["host", "prefix", "seg"], "left").withColumn(
            "prefix",
            F.when(F.col("seg").isNull(), F.col("prefix")).otherwise(
                F.concat("prefix", F.lit("/"), F.when(F.col("lit") == 1, F.col("seg")).otherwise(F.lit("*")))
            ),
        ).drop("seg", "lit")
    deeper = F.when(F.size(segs) > params.depth, F.lit("/**")).otherwise(F.lit(""))
    return level.select(*given, F.concat("prefix", deeper).alias("template"))


def shared_odds(paths: DataFrame, params: TreeParams) -> DataFrame:
    """host, path, labels, and by the path's template over all hosts its smoothed rate and labelled pages (known)."""
    every = paths.groupBy("path").agg(*[F.sum(c).alias(c) for c in ("n", "blocked", "allowed")])
    tree = stage(template_tree(every.withColumn("host", F.lit("")), params), "shared")
    total = tree.agg(F.sum("blocked").alias("b"), F.sum("allowed").alias("a")).first()
    base = ((total["b"] or 0) + 1) / ((total["b"] or 0) + (total["a"] or 0) + 2)
    leaf = tree.groupBy("template").agg(F.sum("blocked").alias("b"), F.sum("allowed").alias("a"))
    rate = (F.col("b") + params.prior_weight * base) / (F.col("b") + F.col("a") + params.prior_weight)
    rated = leaf.select("template", rate.alias("rate"), (F.col("b") + F.col("a")).alias("known"))
    by_path = tree.select("path", "template").join(rated, "template").drop("template")
    # Both sides grow with the pages: shuffled, whatever their size.
    return paths.select("host", "path", "n", "blocked", "allowed").join(by_path.hint("merge"), "path")


def domain_odds(rated: DataFrame, params: TreeParams) -> DataFrame:
    """The rows of rated, with the rate moved by what each parent domain's labelled pages show beyond it.

    From the last label on, a domain multiplies the odds by its blocked over expected blocked pages
    against its allowed over expected allowed ones, each with the prior's weight added.
    """
    w = F.lit(params.prior_weight)
    for k in range(1, params.domains + 1):
        rated = rated.withColumn("domain", F.substring_index("host", ".", -k))
        expected = (F.col("blocked") + F.col("allowed")) * F.col("rate")
        seen = rated.groupBy("domain").agg(
            F.sum("blocked").alias("db"), F.sum("allowed").alias("da"), F.sum(expected).alias("eb"),
            F.sum(F.col("blocked") + F.col("allowed") - expected).alias("ea"),
        )
        factor = (F.col("db") + w) / (F.col("eb") + w) * (F.col("ea") + w) / (F.col("da") + w)
        rated = stage(rated.join(seen.select("domain", factor.alias("factor")), "domain"), "domains")
        odds = F.col("rate") / (1 - F.col("rate")) * F.col("factor")
        rated = rated.withColumn("rate", odds / (1 + odds)).drop("domain", "factor")
    return rated


def rejected(tree: DataFrame, params: TreeParams) -> DataFrame:
    """host, path, bad: the paths of rejected templates that some page has beyond the rules."""
    leaf = stage(tree.groupBy("host", "template").agg(F.sum("blocked").alias("b"), F.sum("allowed").alias("a")), "leaves")
    prior_rate = F.when(F.col("known") >= params.min_labelled, F.col("rate")).otherwise(F.lit(0.5))
    purity = (F.col("b") + params.prior_weight * prior_rate) / (F.col("b") + F.col("a") + params.prior_weight)
    enough = F.greatest(F.col("known"), F.col("b") + F.col("a")) >= params.min_labelled
    # Both sides come straight from a shuffle, so that Spark can split a template with many paths.
    return (
        tree.join(leaf.hint("merge"), ["host", "template"]).where(enough & (purity >= params.reject_purity))
        .where((F.col("host") != "") & (F.col("blocked") + F.col("allowed") < F.col("n")))  # only paths that no rule decides
        .select("host", "path", F.lit(True).alias("bad"))
    )


def judge(pages: DataFrame, rules=RULES, params: TreeParams = TreeParams()) -> DataFrame:
    """page_id, host, path, rule, verdict: one row per row of pages."""
    host, path = host_path(F.col("url"))
    p = pages.select("page_id", host.alias("host"), path.alias("path"))
    name, verdict = rule_of(F.col("host"), F.col("path"), rules)
    p = p.withColumns({"rule": name, "ruled": verdict})
    counted = stage(
        p.groupBy("host", "path").agg(
            F.count(F.lit(1)).alias("n"),
            F.sum((F.col("ruled") == "block").cast("long")).alias("b"),
            F.sum((F.col("ruled") == "allow").cast("long")).alias("a"),
        ).select("host", "path", "n", F.coalesce("b", F.lit(0)).alias("blocked"), F.coalesce("a", F.lit(0)).alias("allowed")),
        "paths",
    )
    # The odds travel through the host's tree with their path, so that no table of all paths is joined to it.
    tree = stage(template_tree(domain_odds(shared_odds(counted, params), params), params), "templates")
    bad = stage(rejected(tree, params), "rejected")
    out = p.join(bounded(bad), ["host", "path"], "left")
    own = F.when(F.coalesce("bad", F.lit(False)), F.lit("block")).otherwise(F.lit("allow"))
    return out.select("page_id", "host", "path", "rule", F.coalesce("ruled", own).alias("verdict"))
