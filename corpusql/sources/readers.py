"""Collections from files, and sinks for extracted tuples."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

DOCUMENT = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType())])


def read_collection(spark: SparkSession, path: str, fmt: str = "parquet", schema: T.StructType = DOCUMENT, **options) -> DataFrame:
    """doc_id, text from parquet, json, csv, orc, or a folder of whole text files (ids are hashes of their paths)."""
    if fmt == "text":
        files = spark.read.text(path, wholetext=True)
        return files.select(F.xxhash64(F.col("_metadata.file_path")).alias("doc_id"), F.col("value").alias("text"))
    if fmt == "html":
        raw = spark.read.format("binaryFile").load(path)
        return raw.select(F.xxhash64("path").alias("doc_id"), strip_markup(F.decode("content", "UTF-8")).alias("text"))
    if fmt == "csv":
        options = {"header": True, "multiLine": True, "escape": '"'} | options
    return spark.read.schema(schema).options(**options).format(fmt).load(path)


def strip_markup(html):
    """Text of an html column: scripts, styles and tags become spaces."""
    bare = F.regexp_replace(html, r"(?is)<(script|style)\b.*?</\1\s*>|<!--.*?-->", " ")
    return F.trim(F.regexp_replace(F.regexp_replace(bare, "<[^>]*>", " "), r"\s+", " "))


def write_tuples(raw: DataFrame, path: str, partition: str | None = None, mode: str = "append") -> None:
    """Raw tuples to the auxiliary store."""
    w = raw.write.mode(mode)
    (w.partitionBy(partition) if partition else w).parquet(path)


def save_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> None:
    """A collection or index table bucketed by key: later joins on it need no shuffle of this side."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def run_only(df: DataFrame) -> None:
    """Executes without keeping anything, for timing."""
    df.write.format("noop").mode("overwrite").save()
