"""Benchmark decontamination by SimHash of item-sized windows (DataFrame functions only).

Windows: a window as similar to an item as asked holds most of the item's weight. The rarest shingles
of an item, its anchors, are looked up in every text. The anchor weight that a window of the item's
length would hold changes only where an anchor enters or leaves it, so running sums over these places
give every start whose window can still be similar enough, wherever its parts lie; none is lost.

Each distinct window gets a 64-bit SimHash over its weighted shingles. Windows and items of one length
meet in a multi-index of a few bit blocks: two fingerprints within the radius differ in one block at
least by no more than radius // blocks bits, and items are entered under all such values. Survivors
are verified by the weighted Jaccard similarity of their shingles, as bags.

Shingles weigh log(1 + items / items that have it) + 1, in whole millionths, once for each occurrence.
Words are lower-case runs of letters and digits. Items of fewer words than a shingle are one shingle
as a whole and are met by windows of that many words.

Defined cases: null or empty texts match nothing; a text shorter than an item is one window; repeated
documents and items are reported once per pair of ids, null ids included; ties between windows go to
the first; empty tables give an empty result; `clean` drops all rows of a null id if one matches.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W

from corpusql.llm.common import bounded, let, spare, stage

UNIT = 1_000_000  # of a weight: whole numbers add up alike in any order


@dataclass(frozen=True)
class WindowParams:
    size: int = 5  # words of a shingle
    similarity: float = 0.8
    radius: int = 18  # bits; at a similarity of 0.8 about 0.3 % of the pairs lie beyond
    blocks: int = 7
    margin: float = 0.4  # share of an item's weight that its anchors hold beyond what a window may lack


def tokens(text: Column) -> Column:
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+"), lambda w: w != "")


def shingles(w: Column, size: int) -> Column:
    """Hashes of the size-word shingles of a word array, in order; none for a shorter array."""
    return F.when(F.size(w) < size, F.array().cast("array<bigint>")).otherwise(
        F.transform(F.sequence(F.lit(0), F.size(w) - size), lambda i: F.xxhash64(*[F.get(w, i + j) for j in range(size)]))
    )


def prints(bags: DataFrame, key: str) -> DataFrame:
    """key, total, fp: the weight and the fingerprint of each bag of rows (key, h, c, units)."""
    weighed = bags.withColumn("weight", F.expr("c * units"))
    sums = [F.expr(f"sum(if(getbit(h, {b}) = 1, weight, -weight)) AS b{b}") for b in range(64)]
    fp = " + ".join(f"shiftleft(cast(b{b} > 0 AS bigint), {b})" for b in range(64))  # no bit twice: no carry
    return weighed.groupBy(key).agg(F.sum("weight").alias("total"), *sums).select(key, "total", F.expr(f"{fp} AS fp"))


def edges(n: int) -> list[tuple[int, int]]:
    """First and next bit of n nearly equal blocks of 64."""
    at = [round(i * 64 / n) for i in range(n + 1)]
    return list(zip(at, at[1:]))


def masks(width: int, most: int) -> list[int]:
    """All numbers of that many bits with at most so many of them set."""
    return [sum(1 << b for b in c) for k in range(most + 1) for c in combinations(range(width), k)]


def entries(params: WindowParams, probed: bool) -> str:
    """SQL for an array of (no, value): the blocks of the fingerprint fp, or all values near enough to them."""
    out = []
    for i, (a, b) in enumerate(edges(params.blocks)):
        value = f"shiftrightunsigned(fp, {a}) & {(1 << (b - a)) - 1}L"
        near = masks(b - a, params.radius // params.blocks) if probed else [0]
        out.append(f"transform(array({', '.join(f'{m}L' for m in near)}), m -> struct({i} AS no, ({value}) ^ m AS value))")
    return f"flatten(array({', '.join(out)}))"


def item_tables(benchmark: DataFrame, params: WindowParams) -> tuple[DataFrame, DataFrame, DataFrame]:
    """items (item, item_id, n, k, total, fp), bags (item, h, c, units), anchors (h, item, n, k, units, need)."""
    w = benchmark.select("item_id", tokens(F.col("text")).alias("w")).where(F.size("w") > 0)
    k = F.least(F.size("w"), F.lit(params.size))
    short = [F.when(F.size("w") == s, shingles(F.col("w"), s)) for s in range(1, params.size)]
    named = w.select("item_id", F.size("w").alias("n"), k.alias("k"), F.coalesce(*short, shingles(F.col("w"), params.size)).alias("sh"))
    items = stage(named.distinct().withColumn("item", F.xxhash64("item_id", "n", "sh")), "items")
    n_items = max(items.count(), 1)
    counts = items.select("item", F.explode("sh").alias("h")).groupBy("item", "h").agg(F.count(F.lit(1)).alias("c"))
    share = F.log1p(F.lit(float(n_items)) / F.count(F.lit(1))) + 1
    weights = counts.groupBy("h").agg(F.round(share * UNIT).cast("long").alias("units"))
    bags = stage(counts.join(weights, "h"), "item-bags")
    known = stage(items.select("item", "item_id", "n", "k").join(prints(bags, "item"), "item"), "item-prints")

    rarest = W.Window.partitionBy("item").orderBy(F.desc("units"), "h")
    held = F.sum(F.col("c") * F.col("units")).over(rarest)
    lack = 1 - params.similarity
    ranked = bags.join(known.select("item", "n", "k", "total"), "item").withColumn("held", held)
    chosen = ranked.where(F.col("held") - F.col("c") * F.col("units") < (lack + params.margin) * F.col("total"))
    need = F.max("held").over(W.Window.partitionBy("item")) - lack * F.col("total") - 1
    anchors = stage(chosen.select("h", "item", "n", "k", "units", need.alias("need")), "anchors")
    return known, bags, anchors


def candidate_windows(docs: DataFrame, anchors: DataFrame, k: int) -> DataFrame:
    """doc_id, start, n, key, sh: windows that may be similar to an item, by its shingles of k words."""
    anchors = anchors.where(F.col("k") == k).drop("k")
    texts = docs.select("doc_id", F.xxhash64("text").alias("body"), tokens(F.col("text")).alias("w"))
    placed = texts.select("doc_id", "body", F.size("w").alias("words"), F.posexplode(shingles(F.col("w"), k)).alias("pos", "h"))
    hits = placed.join(bounded(anchors), "h").select("doc_id", "body", "words", "pos", "item", "n", "units", "need").distinct()
    first = F.greatest(F.lit(0), F.col("pos") - F.col("n") + k)
    last = F.least(F.col("pos"), F.greatest(F.lit(0), F.col("words") - F.col("n")))
    enter, leave = F.struct(first.alias("at"), F.col("units").alias("d")), F.struct((last + 1).alias("at"), (-F.col("units")).alias("d"))
    steps = hits.select("doc_id", "body", "item", "n", "need", F.inline(F.array(enter, leave)))
    steps = steps.groupBy("doc_id", "body", "item", "n", "need", "at").agg(F.sum("d").alias("d"))
    by = W.Window.partitionBy("doc_id", "body", "item").orderBy("at")
    runs = steps.withColumns({"held": F.sum("d").over(by), "next": F.lead("at").over(by)})
    able = runs.where((F.col("held") > 0) & (F.col("held") >= F.col("need")) & F.col("next").isNotNull())
    starts = able.select("doc_id", "body", "n", F.explode(F.sequence(F.col("at"), F.col("next") - 1)).alias("start"))
    by_doc = stage(starts.groupBy("doc_id", "body").agg(F.collect_set(F.struct("start", "n")).alias("at")), "windows")

    # Only documents with such windows are read again, and only their windows' shingles go on.
    d, b = docs.select("doc_id", "text", F.xxhash64("text").alias("body")).alias("d"), bounded(by_doc).alias("b")
    again = d.join(b, (F.col("d.body") == F.col("b.body")) & F.col("d.doc_id").eqNullSafe(F.col("b.doc_id")))
    again = again.select("d.doc_id", "b.at", tokens(F.col("d.text")).alias("w"))
    window = lambda sh: F.transform(
        "at", lambda a: F.struct(a["start"].alias("start"), a["n"].alias("n"), F.slice(sh, a["start"] + 1, a["n"] - (k - 1)).alias("sh"))
    )
    cut = again.select("doc_id", F.inline(let(shingles(F.col("w"), k), window)))
    return cut.select("doc_id", "start", "n", F.xxhash64("n", "sh").alias("key"), "sh")


def near_pairs(windows: DataFrame, items: DataFrame, params: WindowParams) -> DataFrame:
    """key, item, distance: all windows (key, n, fp) and items of one length within the radius."""
    a = windows.select("key", "n", "fp", F.inline(F.expr(entries(params, False))))
    b = items.select("item", "n", F.col("fp").alias("fp2"), F.inline(F.expr(entries(params, True))))
    distance = F.bit_count(F.col("fp").bitwiseXOR(F.col("fp2")))
    met = a.join(b, ["n", "no", "value"]).where(distance <= params.radius)
    return met.select("key", "item", distance.alias("distance")).distinct()


def matches(docs: DataFrame, benchmark: DataFrame, params: WindowParams = WindowParams()) -> DataFrame:
    """doc_id, item_id, start, n_words, distance, similarity: the best window per document and item."""
    items, bags, anchors = item_tables(benchmark, params)
    new = round((math.log1p(max(items.count(), 1)) + 1) * UNIT)  # units of a shingle that no item has
    sizes = sorted({r["k"] for r in items.select("k").distinct().collect()} | {params.size})  # params.size values at most
    cut = stage(reduce(DataFrame.union, [candidate_windows(docs, anchors, k) for k in sizes]), "cut")
    distinct = cut.groupBy("key", "n").agg(F.first("sh").alias("sh"))
    held = distinct.select("key", "n", F.explode("sh").alias("h")).groupBy("key", "n", "h").agg(F.count(F.lit(1)).alias("c"))
    held = stage(held.join(bags.select("h", "units").distinct(), "h", "left").fillna(new, ["units"]), "window-bags")
    windows = stage(prints(held, "key").join(distinct.select("key", "n"), "key"), "window-prints")
    near = stage(near_pairs(windows, items, params), "near")

    # Weighted Jaccard similarity: of a shingle, both hold the smaller count.
    both = near.join(held.select("key", "h", F.col("c").alias("c1")), "key").join(bounded(bags), ["item", "h"])
    shared = both.groupBy("key", "item", "distance").agg(F.sum(F.least("c1", "c") * F.col("units")).alias("shared"))
    weighed = shared.join(windows.select("key", F.col("total").alias("t1")), "key").join(bounded(items), "item")
    similarity = F.col("shared") / (F.col("t1") + F.col("total") - F.col("shared"))
    good = stage(weighed.select("key", "item_id", "distance", similarity.alias("similarity")).where(F.col("similarity") >= params.similarity), "verified")
    hit = cut.select("doc_id", "start", "n", "key").join(bounded(good), "key")
    best = F.min(F.struct((-F.col("similarity")).alias("s"), F.col("start"), F.col("n"), F.col("distance")))
    return hit.groupBy("doc_id", "item_id").agg(best.alias("b")).select(
        "doc_id", "item_id", F.col("b.start").alias("start"), F.col("b.n").alias("n_words"),
        F.col("b.distance").cast("int").alias("distance"), F.round(-F.col("b.s"), 6).alias("similarity"),
    )


def clean(docs: DataFrame, benchmark: DataFrame, params: WindowParams = WindowParams()) -> DataFrame:
    """The rows of docs without a window similar to an item; all columns stay."""
    gone = spare(docs, "gone")
    bad = stage(matches(docs, benchmark, params).select(F.col("doc_id").alias(gone)).distinct(), "contaminated")
    return docs.join(bounded(bad), F.col("doc_id").eqNullSafe(F.col(gone)), "left_anti")
