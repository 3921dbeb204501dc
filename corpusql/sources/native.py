"""Native bindings: relations read straight from the given tables, with strict pattern extractors."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from corpusql.catalog import Catalog
from corpusql.extractors.base import RegexExtractor, regex_extractor
from corpusql.functions.staging import table

#: Patterns of the source relations, with the group that is the value.
SOURCE_PATTERNS = {
    "license": (r"Released under the MIT License\.|Licensed under the Apache License, Version 2\.0\.|This work is licensed under the GNU General Public License, version 3\.|Licensed under CC BY-NC 4\.0\.", 0),
    "email": (r"[a-z.0-9]+@mail\d+\.example\.com", 0),
    "ip": (r"\d{1,3}\.\d{1,3}\.\d{1,3}\.\d{1,3}", 0),
    "phone": (r"\+1 \(\d{3}\) \d{3}-\d{4}", 0),
    "token": (r'token = "([0-9a-f]{40})"', 1),
    "card": (r"\d{16}", 0),
}
#: Words that mark an abusive tone.
INSULTS = ("disgusting", "idiot", "moron", "pathetic", "stupid", "worthless")


def source_extractor(attr: str) -> RegexExtractor:
    pattern, group = SOURCE_PATTERNS[attr]
    return regex_extractor(f"src_{attr}", "source", attr, pattern, group, keys={"source": "source"})


def source_catalog() -> Catalog:
    c = Catalog()
    for attr in SOURCE_PATTERNS:
        c.relation(f"src_{attr}", "source", attr, [f"regex_src_{attr}"], trusted=True, key_written=False)
    c.view("source_info", [f"src_{a}" for a in SOURCE_PATTERNS])
    return c


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").select("doc_id", "text", "source", "lang")


def site_relations(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """host with lang, title and owner of each page; three extractors of the language differ in quality."""
    p = table(spark, sf_dir, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), "url", "html")
    one = lambda pattern, col="html": F.regexp_extract(F.col(col), pattern, 1)

    def rel(name, value):
        return p.select(F.col("page_id").alias("doc_id"), "host", value.alias(name), F.lit(1.0).alias("confidence")).where(F.col(name) != "")

    words = F.split(F.lower(F.regexp_replace("html", "<[^>]*>", " ")), r"\s+")
    count = lambda stop: F.size(F.filter(words, lambda w: w.isin(*stop)))
    #: Stop words by language.
    stops = {"en": ("the", "and", "of", "to"), "de": ("der", "die", "und", "das"), "fr": ("le", "la", "les", "des"), "es": ("el", "los", "que", "una")}
    guess = F.array_max(F.array(*[F.struct(count(s).alias("n"), F.lit(k).alias("k")) for k, s in stops.items()]))["k"]
    return {
        "lang": rel("lang", one(r'<html lang="([a-z]+)"')),
        "lang_url": rel("lang", one(r"^https?://[^/]+/([a-z]{2})/", "url")),
        "lang_words": rel("lang", guess),
        "title": rel("title", one(r"<title>([^<]*)</title>")),
        "footer": rel("owner", F.trim(one(r"<footer>[^<]*&middot;([^<]*)</footer>"))),
    }


def insult_pattern(k: int = len(INSULTS)) -> str:
    """One of the first k insults as a word of a lower-cased text."""
    return "(^|[^a-z])(" + "|".join(INSULTS[:k]) + ")([^a-z]|$)"


def tone(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, tone: abusive if an insult occurs as a word."""
    d = table(spark, sf_dir, "documents").select("doc_id", "text")
    hit = F.lower("text").rlike(insult_pattern())
    return d.select(F.col("doc_id").cast("string").alias("doc"), F.when(hit, "abusive").otherwise("plain").alias("tone"))


def cust_segment(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "customer").select(F.col("c_custkey").cast("string").alias("cust"), F.col("c_mktsegment").alias("segment"))


def cust_priority(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "orders").select(F.col("o_custkey").cast("string").alias("cust"), F.col("o_orderpriority").alias("priority"))


def user_action(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "events").select(F.col("user_id").cast("string").alias("user"), F.col("event_type").alias("action"))


def dialogues(spark, sf_dir) -> DataFrame:
    """conv_id as doc_id, text: turns joined by line feeds in turn order."""
    c = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    turns = F.transform(F.array_sort(F.collect_list(F.struct("turn", "role", "text"))), lambda t: t["text"])
    return c.groupBy(F.col("conv_id").alias("doc_id")).agg(F.array_join(turns, "\n").alias("text"))
