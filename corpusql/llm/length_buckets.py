"""Packing into optimal length buckets.

A global histogram of lengths (a bounded number of bins, whatever the input) is summed by Spark; a
dynamic program over it chooses the bucket boundaries with the least padding; inside each bucket
documents are numbered over the whole bucket, without gathering it in one task, and cut into batches
of a token budget. Lengths are counted with the tokenizer of a vocabulary file, plus one end token, as
the query does; without such a file in words plus one, or by any long column that is given.

Defined cases: null or empty text has length 1 (the end token); a document longer than the budget
forms a batch of its own, whole; ties are ordered by a hash and then the id; repeated rows are
packed one by one; an empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W

from corpusql.llm.chat_windows import counter
from corpusql.llm.common import stage

#: Lengths up to this are bins of their own; beyond, 64 bins for each doubling.
EXACT_BINS = 1024
STEPS = 64


@dataclass(frozen=True)
class PackParams:
    buckets: int = 16
    budget: int = 65_536
    shards: int = 256
    vocabulary: str | None = None  # a .tiktoken file on every node


def with_tokens(docs: DataFrame, vocabulary: str) -> DataFrame:
    """doc_id, length, h: tokens of the whole text plus an end token, counted in Arrow batches."""

    def run(batches):
        import pyarrow as pa

        count = counter(vocabulary)
        for b in batches:
            n = [count(t.as_py() or "") + 1 for t in b.column("text")]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(n, pa.int64()), b.column("h")], ["doc_id", "length", "h"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    given = docs.select("doc_id", "text", F.xxhash64("doc_id", "text").alias("h"))
    return given.mapInArrow(run, f"doc_id {kind}, length long, h long")


def word_count(text: Column) -> Column:
    """Words plus an end token."""
    body = F.trim(F.translate(F.coalesce(text, F.lit("")), "\t\n\u000b\f\r", "     "))
    return (F.size(F.regexp_extract_all(body, F.lit(r"[^\x20]+"), F.lit(0))) + 1).cast("long")


def bin_of(length: Column) -> Column:
    scaled = EXACT_BINS + F.ceil(F.log2(length / F.lit(EXACT_BINS)) * STEPS)
    return F.when(length <= EXACT_BINS, length).otherwise(scaled).cast("long")


def choose_boundaries(count, total, top, k: int) -> list[int]:
    """Upper lengths of at most k buckets with the least padding, by dynamic programming over bins.

    count, total and top are the bins' documents, tokens and greatest length, by rising length.
    """
    n = len(count)
    if n == 0:
        return []
    c = np.concatenate([[0], np.cumsum(np.asarray(count, dtype=np.float64))])
    top = np.asarray(top, dtype=np.float64)
    best = c[1:] * top  # padded size of the first bins in one bucket
    cut = [np.zeros(n, dtype=np.int64)]
    for _ in range(1, min(k, n)):
        new, at = best.copy(), np.full(n, -1)
        for j in range(1, n):
            cost = best[:j] + (c[j + 1] - c[1 : j + 1]) * top[j]
            i = int(np.argmin(cost))
            if cost[i] < new[j]:
                new[j], at[j] = cost[i], i
        cut.append(at)
        if new[-1] >= best[-1]:
            cut.pop()
            break
        best = new
    ends, j = [], n - 1
    for at in reversed(cut[1:]):
        if at[j] >= 0:
            ends.append(j)
            j = int(at[j])
    ends.append(j)
    return [int(top[e]) for e in sorted(ends)]


def histogram(lengths: DataFrame) -> list:
    return (
        lengths.groupBy(bin_of(F.col("length")).alias("bin"))
        .agg(F.count(F.lit(1)).alias("n"), F.sum("length").alias("total"), F.max("length").alias("top"))
        .orderBy("bin")
        .collect()
    )


def pack(docs: DataFrame, params: PackParams = PackParams(), length: Column | None = None) -> DataFrame:
    """doc_id, length, bucket, padded, batch, slot: one row per row of docs."""
    if length is None and params.vocabulary:
        lengths = stage(with_tokens(docs, params.vocabulary), "lengths")
    else:
        size = word_count(F.col("text")) if length is None else length
        lengths = stage(docs.select("doc_id", size.alias("length"), F.xxhash64("doc_id", "text").alias("h")), "lengths")
    bins = histogram(lengths)
    ends = choose_boundaries([b["n"] for b in bins], [b["total"] for b in bins], [b["top"] for b in bins], params.buckets)
    upper = F.lit(ends or [1])
    placed = lengths.withColumn("bucket", F.size(F.filter(upper, lambda e: e < F.col("length"))))
    placed = placed.withColumn("shard", F.pmod("h", F.lit(params.shards)).cast("int"))
    counts = placed.groupBy("bucket", "shard").agg(F.count(F.lit(1)).alias("m"))  # at most buckets * shards rows
    before = F.sum("m").over(W.Window.partitionBy("bucket").orderBy("shard").rowsBetween(W.Window.unboundedPreceding, -1))
    offsets = counts.select("bucket", "shard", F.coalesce(before, F.lit(0)).alias("before"))
    own = F.row_number().over(W.Window.partitionBy("bucket", "shard").orderBy("h", "doc_id"))
    numbered = placed.withColumn("own", own).join(F.broadcast(offsets), ["bucket", "shard"])
    padded = F.get(upper, F.col("bucket")).cast("long")
    room = F.greatest(F.lit(1), F.floor(F.lit(params.budget) / padded))
    at = F.col("before") + F.col("own") - 1
    return numbered.select(
        "doc_id", "length", "bucket", padded.alias("padded"), F.floor(at / room).alias("batch"), (at % room).alias("slot")
    )
