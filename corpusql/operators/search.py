"""Boolean search over a collection: postings in document blocks, hit counts, phrases.

postings(part, token, block, doc_ids) is partitioned by a hash of the token and holds document ids in
blocks, so that frequent tokens spread over many rows; token_stats(token, df) answers hit counts of
single words without reading any posting.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from corpusql.functions.staging import bounded, shared_dir, stage
from corpusql.functions.text import tokens, words_of

BLOCK = 65_536
PARTS = 16


@dataclass(frozen=True)
class Index:
    postings: DataFrame
    token_stats: DataFrame
    n_docs: int
    parts: int = PARTS


def build_index(corpus: DataFrame, path: str | None = None, parts: int = PARTS) -> Index:
    """Indexes corpus(doc_id, text) into two tables under path; one shuffle, combined on the map side."""
    spark = corpus.sparkSession
    path = path or f"{shared_dir(spark)}/index-{__import__('uuid').uuid4().hex}"
    flat = corpus.select("doc_id", F.explode(F.array_distinct(tokens(F.col("text")))).alias("token"))
    flat = flat.withColumn("block", F.floor(F.col("doc_id") / BLOCK))
    lists = flat.groupBy("token", "block").agg(F.array_sort(F.collect_list("doc_id")).alias("doc_ids"))
    lists = lists.withColumn("part", part_of(F.col("token"), parts))
    lists.sortWithinPartitions("part", "token").write.mode("overwrite").partitionBy("part").parquet(f"{path}/postings")
    postings = spark.read.parquet(f"{path}/postings")
    postings.groupBy("token").agg(F.sum(F.size("doc_ids")).alias("df")).write.mode("overwrite").parquet(f"{path}/token_stats")
    return open_index(spark, path, corpus.count(), parts)


def open_index(spark: SparkSession, path: str, n_docs: int, parts: int = PARTS) -> Index:
    return Index(spark.read.parquet(f"{path}/postings"), spark.read.parquet(f"{path}/token_stats"), n_docs, parts)


def part_of(token: Column, parts: int) -> Column:
    return F.pmod(F.xxhash64(token), F.lit(parts)).cast("int")


def _lookup(index: Index, words: list[str]) -> DataFrame:
    """The postings of a few words: partitions and row groups of others are skipped."""
    spark = index.postings.sparkSession
    # The hash is folded on the driver side by Spark itself, so that partition pruning sees constants.
    known = [r[0] for r in spark.createDataFrame([(w,) for w in words], "token string").select(part_of(F.col("token"), index.parts)).collect()]
    return index.postings.where(F.col("part").isin(known) & F.col("token").isin(words))


def search_all(index: Index, words: list[str]) -> DataFrame:
    """doc_id of the documents that hold all words."""
    words = sorted({t for w in words for t in words_of(w)})
    if not words:
        raise ValueError("a search needs a word")
    flat = _lookup(index, words).select("token", F.explode("doc_ids").alias("doc_id"))
    return flat.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == len(words)).select("doc_id")


def search_many(index: Index, wanted: DataFrame) -> DataFrame:
    """(qid, doc_id) for many conjunctive queries given as (qid, token), all in one job."""
    w = wanted.distinct()
    need = w.groupBy("qid").agg(F.count(F.lit(1)).alias("need"))
    w = w.withColumn("part", part_of(F.col("token"), index.parts))
    flat = index.postings.join(F.broadcast(w) if w.count() <= 100_000 else w, ["part", "token"]).select("qid", F.explode("doc_ids").alias("doc_id"))
    hit = flat.groupBy("qid", "doc_id").agg(F.count(F.lit(1)).alias("n"))
    return hit.join(F.broadcast(need) if need.count() <= 100_000 else need, "qid").where("n = need").select("qid", "doc_id")


def search_phrase(index: Index, corpus: DataFrame, phrase: str) -> DataFrame:
    """Documents that hold the phrase: all its words by index, then a look at the candidates' texts."""
    ids = search_all(index, words_of(phrase))
    return (
        corpus.select("doc_id", "text").join(bounded(ids), "doc_id", "left_semi")
        .where(F.contains(F.lower("text"), F.lit(phrase.lower()))).select("doc_id")
    )


def search_phrases(index: Index, corpus: DataFrame, phrases: DataFrame) -> DataFrame:
    """(qid, doc_id) for many phrases given as (qid, phrase): candidates by each one's rarest word.

    Texts are read once; only candidates' texts go on, and a text meets only the phrases whose rarest word it holds.
    """
    flat = phrases.select("qid", "phrase", F.explode(F.array_distinct(tokens(F.col("phrase")))).alias("token"))
    stats = index.token_stats
    known = flat.join(stats, "token", "left")
    # A phrase with a word that no document holds has no hit: the inner join below drops it.
    rare = known.groupBy("qid", "phrase").agg(F.min_by("token", F.struct(F.coalesce("df", F.lit(0)), "token")).alias("token"))
    rare = rare.withColumn("part", part_of(F.col("token"), index.parts))
    cand = stage(index.postings.join(rare, ["part", "token"]).select("qid", "phrase", F.explode("doc_ids").alias("doc_id")), "candidates")
    texts = corpus.select("doc_id", "text").join(bounded(cand.select("doc_id").distinct()), "doc_id", "left_semi")
    return (
        cand.join(texts, "doc_id")
        .where(F.contains(F.lower("text"), F.lower("phrase"))).select("qid", "doc_id")
    )


def count_hits(index: Index, words: list[str]) -> int:
    """Matching documents without fetching any: from the statistics for one word, else from postings."""
    words = sorted({t for w in words for t in words_of(w)})
    if len(words) == 1:
        row = index.token_stats.where(F.col("token") == words[0]).first()
        return int(row["df"]) if row else 0
    return search_all(index, words).count()


def count_hits_many(index: Index, wanted: DataFrame) -> DataFrame:
    """(qid, hits) for many conjunctions (qid, token); queries without a hit are missing."""
    return search_many(index, wanted).groupBy("qid").agg(F.count(F.lit(1)).alias("hits"))
