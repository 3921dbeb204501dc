"""Learning keyword queries that single out documents useful to an extractor."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpusql.functions.staging import stage
from corpusql.functions.text import tokens

MAX_WORDS_SEEN = 1_000


def labelled_documents(train: DataFrame, extractor, sample: int, likely: DataFrame | None = None) -> DataFrame:
    """doc_id, text, useful: half a hash sample, half documents in likely(doc_id), run through the extractor."""
    order = F.xxhash64("doc_id", F.lit(11))
    part = train.orderBy(order).limit(sample if likely is None else sample // 2)
    if likely is not None:
        part = part.union(train.join(likely.select("doc_id").distinct(), "doc_id", "left_semi").orderBy(order).limit(sample - sample // 2)).dropDuplicates(["doc_id"])
    part = stage(part, "label-sample")
    useful = extractor.apply(part).select("doc_id").distinct().withColumn("_u", F.lit(1))
    return stage(part.join(useful, "doc_id", "left").select("doc_id", "text", F.coalesce("_u", F.lit(0)).alias("useful")), "labelled")


def learn_queries(
    labelled: DataFrame, max_queries: int = 6, max_words: int = 2, method: str = "greedy_rules", excluded: str | None = None,
    min_precision: float = 0.5, target: float = 0.98,
) -> list[tuple[str, ...]]:
    """Conjunctions of words from labelled(doc_id, text, useful); entity values (pattern excluded) are left out.

    Methods: log_odds (single words by smoothed log-odds times root df), greedy_rules (conjunctions
    grown on what is not covered yet, topped up by log_odds), bm25_offer (relevance weight times useful df).
    """
    n = labelled.agg(F.count(F.lit(1)).alias("n"), F.sum("useful").alias("u")).first()
    total, useful = n["n"] or 0, n["u"] or 0
    if not useful:
        return []
    flat = labelled.select("doc_id", "useful", F.explode(F.array_distinct(tokens(F.col("text")))).alias("t"))
    if excluded:
        flat = flat.where(~F.col("t").rlike(excluded))
    df = flat.groupBy("t").agg(F.count(F.lit(1)).alias("df"), F.sum("useful").alias("du")).where((F.col("df") >= 2) & (F.col("df") <= 0.8 * total))
    odds = F.log((F.col("du") + 0.5) / (useful - F.col("du") + 0.5)) - F.log(
        (F.col("df") - F.col("du") + 0.5) / (total - useful - F.col("df") + F.col("du") + 0.5)
    )
    rank = odds * F.col("du") if method == "bm25_offer" else odds * F.sqrt("df")
    top = df.withColumn("score", F.round(rank, 9)).where("du > 0 and score > 0").orderBy(F.desc("score"), "t").limit(MAX_WORDS_SEEN)
    words = [r["t"] for r in top.collect()]
    singles = [(w,) for w in words[:max_queries]]
    if method in ("log_odds", "bm25_offer"):
        return subsume(singles)[:max_queries]
    if method != "greedy_rules":
        raise ValueError(f"unknown method {method}")
    # Documents of the sample as sets of ids; the sample is bounded, and so are the words.
    rows = flat.join(F.broadcast(top.select("t")), "t", "left_semi").groupBy("t").agg(F.collect_list("doc_id").alias("d")).collect()
    docs = {r["t"]: set(r["d"]) for r in rows}
    good = {r["doc_id"] for r in labelled.where("useful = 1").select("doc_id").collect()}
    open_, found = set(good), []
    while open_ and len(found) < max_queries and len(good) - len(open_) < target * len(good):
        rule, have = (), None
        while len(rule) < max_words:
            def value(w):
                d = docs[w] if have is None else have & docs[w]
                hit, fresh = len(d & good), len(d & open_)
                return (hit / len(d) if d else 0.0) * fresh ** 0.5, fresh, w
            best = max((value(w) for w in words if w in docs and w not in rule), default=None)
            if best is None or best[1] == 0:
                break
            grown = docs[best[2]] if have is None else have & docs[best[2]]
            if have is not None and len(grown & good) / len(grown) <= len(have & good) / len(have) + 0.02:
                break
            rule, have = (*rule, best[2]), grown
        if not rule or len(have & good) / len(have) < min_precision:
            break
        found.append(tuple(sorted(rule)))
        open_ -= have
    if open_:
        found += [s for s in singles if s not in found]
    return subsume(found)[:max_queries]


def subsume(queries: list[tuple[str, ...]]) -> list[tuple[str, ...]]:
    """Without queries whose words contain another's: their matches are in the other's."""
    out = []
    for q in queries:
        if q not in out and not any(set(o) < set(q) for o in queries):
            out.append(q)
    return out
