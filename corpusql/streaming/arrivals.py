"""Changing collections: extraction from arriving documents, windowed hit rates, running votes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from corpusql.operators.clean import vote


def read_arrivals(spark: SparkSession, path: str, schema: str = "doc_id long, text string, source string, ts timestamp") -> DataFrame:
    return spark.readStream.schema(schema).parquet(path)


def deduplicated(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Repeated documents are dropped while their first copy is within the watermark."""
    return stream.withWatermark("ts", delay).withColumn("h", F.sha2("text", 256)).dropDuplicatesWithinWatermark(["h"]).drop("h")


def extract_stream(stream: DataFrame, extractor, path: str, checkpoint: str, **trigger):
    """Raw tuples of each micro-batch are appended to the auxiliary store; extractors keep no state."""
    return extractor.apply(stream).writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode("append").trigger(**(trigger or {"availableNow": True})).start()


def hit_rates(stream: DataFrame, words: list[str], size: str = "1 day", slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Documents and hits of any word by event-time window; late rows beyond the watermark are dropped."""
    hit = F.lower("text").rlike("|".join(words)).cast("long")
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    s = stream.withWatermark("ts", delay) if stream.isStreaming else stream
    return s.groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("docs"), F.sum(hit).alias("hits")).select("w.start", "w.end", "docs", "hits")


def sessions(events: DataFrame, user: str, gap: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    s = events.withWatermark("ts", delay) if events.isStreaming else events
    return s.groupBy(user, F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(user, "w.start", "w.end", "n")


class RunningVote:
    """Counts of values by key, merged batch by batch; the vote is read off the counts."""

    def __init__(self, path: str, key: tuple[str, ...], attr: str):
        self.path, self.key, self.attr = path.rstrip("/"), key, attr

    def merge(self, batch: DataFrame, epoch: int) -> None:
        """foreachBatch function: a batch's counts overwrite its own epoch only, so a repeated one changes nothing."""
        counts = batch.groupBy(*self.key, self.attr).agg(F.count(F.lit(1)).alias("n"))
        counts.write.mode("overwrite").parquet(f"{self.path}/epoch={epoch}")

    def start(self, raw_stream: DataFrame, checkpoint: str, **trigger):
        return raw_stream.writeStream.foreachBatch(self.merge).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()

    def current(self, spark: SparkSession) -> DataFrame:
        c = spark.read.parquet(self.path).groupBy(*self.key, self.attr).agg(F.sum("n").alias("n"))
        return c.groupBy(*self.key).agg(F.min_by(self.attr, F.struct(-F.col("n"), F.col(self.attr))).alias(self.attr))


def as_of(arrivals: DataFrame, snapshots: DataFrame) -> DataFrame:
    """arrivals(doc_id, ts) with the latest snapshot(ts, value) at or before each: buckets of a day, then the last."""
    day = lambda c: F.date_trunc("day", c)
    per_day = snapshots.groupBy(day("ts").alias("d")).agg(F.collect_list(F.struct("ts", "value")).alias("today"), F.max(F.struct("ts", "value")).alias("last"))
    from pyspark.sql import window as W

    before = F.last("last", ignorenulls=True).over(W.Window.orderBy("d").rowsBetween(W.Window.unboundedPreceding, -1))
    days = arrivals.select(day("ts").alias("d")).distinct().join(per_day, "d", "full_outer").withColumn("before", before)
    j = arrivals.withColumn("d", day("ts")).join(days, "d", "left")
    own = F.array_max(F.filter(F.coalesce("today", F.array()), lambda s: s["ts"] <= F.col("ts")))
    return j.select("doc_id", "ts", F.coalesce(own["value"], F.col("before.value")).alias("value"))


def revote(raw: DataFrame, key, attrs) -> DataFrame:
    """The batch vote over everything stored, late documents included."""
    return vote(raw, key, attrs)
