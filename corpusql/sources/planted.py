"""The planted collection: known supplier facts written into the given documents by hash rules."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import window as W

from corpusql.functions.staging import bounded, table
from corpusql.functions.text import h32, sql_h32

#: Sentences by fact and template number; the last is the distractor.
SENTENCES = {
    "loc": (
        "{S} keeps its head office in {V}.",
        "Managers of {S} met at the seat in {V}.",
        "In {V}, the firm {S} reported earnings.",
        "{V} remains home to {S}.",
        "{S} shipped goods to {V}.",
    ),
    "acct": (
        "{S} names {V} as key account.",
        "{V} signed again with its vendor {S}.",
        "{S} and {V} renewed their contract.",
        "Orders of {V} fill the books of {S}.",
        "{S} wrote a reminder to {V}.",
    ),
}


def located_in(spark: SparkSession, sf_dir: str) -> DataFrame:
    s, n = table(spark, sf_dir, "supplier"), table(spark, sf_dir, "nation")
    return s.join(F.broadcast(n), s.s_nationkey == n.n_nationkey).select(
        F.col("s_name").alias("supplier"), F.col("n_name").alias("nation")
    )


def in_region(spark: SparkSession, sf_dir: str) -> DataFrame:
    s, n, r = (table(spark, sf_dir, t) for t in ("supplier", "nation", "region"))
    return (
        s.join(F.broadcast(n), s.s_nationkey == n.n_nationkey)
        .join(F.broadcast(r), n.n_regionkey == r.r_regionkey)
        .select(F.col("s_name").alias("supplier"), F.col("r_name").alias("region"))
    )


def key_account(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each supplier's customer of the largest revenue; ties go to the smaller key."""
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_extendedprice", "l_discount")
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    revenue = F.sum((F.col("l_extendedprice") * (1 - F.col("l_discount"))).cast("decimal(18,4)"))
    per = li.join(o, li.l_orderkey == o.o_orderkey).groupBy("l_suppkey", "o_custkey").agg(revenue.alias("revenue"))
    best = per.groupBy("l_suppkey").agg(F.max_by("o_custkey", F.struct("revenue", -F.col("o_custkey"))).alias("c_custkey"))
    s, c = table(spark, sf_dir, "supplier"), table(spark, sf_dir, "customer")
    return (
        best.join(s, best.l_suppkey == s.s_suppkey)
        .join(c.select("c_custkey", "c_name"), "c_custkey")
        .select(F.col("s_name").alias("supplier"), F.col("c_name").alias("customer"))
    )


def facts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """f, supplier, value."""
    loc = located_in(spark, sf_dir).select(F.lit("loc").alias("f"), "supplier", F.col("nation").alias("value"))
    acct = key_account(spark, sf_dir).select(F.lit("acct").alias("f"), "supplier", F.col("customer").alias("value"))
    return loc.union(acct)


def slots(spark: SparkSession, sf_dir: str) -> DataFrame:
    """k, f, supplier, value, kind, template, surface, doc_id, sentence: one row per planted sentence."""
    n_docs = table(spark, sf_dir, "documents").count()
    fact = facts(spark, sf_dir)
    # Values by name: the list that wrong values are drawn from, numbered within each fact kind.
    values = fact.select("f", "value").distinct()
    order = W.Window.partitionBy("f").orderBy("value")
    values = values.withColumns(
        {"at": F.row_number().over(order) - 1, "n": F.count(F.lit(1)).over(W.Window.partitionBy("f"))}
    )
    reps = F.pmod(h32(F.concat_ws("|", "supplier", "f", F.lit("reps"))), F.lit(12))
    s = fact.withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), reps)))
    s = s.withColumn("k", F.concat_ws("|", "supplier", "f", F.col("j").cast("string")))

    def draw(what: str, m) -> Column:
        return F.pmod(h32(F.concat_ws("|", "k", F.lit(what))), F.lit(m) if isinstance(m, int) else m)

    kind = draw("kind", 100)
    s = s.withColumn("kind", F.when(kind < 70, "true").when(kind < 80, "wrong").otherwise("distractor"))
    t = draw("tmpl", 10)
    t = F.when(t < 4, 0).when(t < 7, 1).when(t < 9, 2).otherwise(3)
    t = F.when((F.col("kind") == "wrong") & (t == 0), 1).otherwise(t)
    s = s.withColumn("template", F.when(F.col("kind") == "distractor", 4).otherwise(t))
    surf = draw("surf", 10)
    s = s.withColumn(
        "surface",
        F.when(surf < 4, F.col("supplier")).when(surf < 7, F.concat("supplier", F.lit(" Corp"))).otherwise(F.concat("supplier", F.lit(" Corporation"))),
    )
    eighth, place = n_docs // 8, h32(F.concat_ws("|", "k", F.lit("doc")))
    s = s.withColumn(
        "doc_id",
        F.when(F.col("template") == 4, 1 + 8 * F.pmod(place, F.lit(eighth)))
        .when(F.col("template") == 3, F.pmod(place, F.lit(n_docs)))
        .otherwise(8 * F.pmod(place, F.lit(eighth))).cast("long"),
    )
    own = values.select("f", F.col("value"), F.col("at").alias("own_at"), "n")
    s = s.join(F.broadcast(own), ["f", "value"])
    drawn = draw("wrong", F.col("n"))
    s = s.withColumn("at", F.when(drawn == F.col("own_at"), F.pmod(drawn + 1, F.col("n"))).otherwise(drawn))
    s = s.join(F.broadcast(values.select("f", "at", F.col("value").alias("other"))), ["f", "at"])
    s = s.withColumn("stated", F.when(F.col("kind") == "true", F.col("value")).otherwise(F.col("other")))
    text = F.lit(None).cast("string")
    for f, forms in SENTENCES.items():
        for i, form in enumerate(forms):
            filled = F.replace(F.replace(F.lit(form), F.lit("{S}"), F.col("surface")), F.lit("{V}"), F.col("stated"))
            text = F.when((F.col("f") == f) & (F.col("template") == i), filled).otherwise(text)
    return s.select("k", "f", "supplier", F.col("stated").alias("value"), "kind", "template", "surface", "doc_id", text.alias("sentence"))


def planted(spark: SparkSession, sf_dir: str, planted_slots: DataFrame | None = None) -> DataFrame:
    """doc_id, text, lang, source, split (0 training, 1 test): documents with their planted lines."""
    s = planted_slots if planted_slots is not None else slots(spark, sf_dir)
    lines = s.groupBy("doc_id").agg(
        F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("k", "sentence"))), lambda x: x["sentence"]), "\n").alias("lines")
    )
    d = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    split = F.pmod(h32(F.concat(F.lit("split|"), F.col("doc_id").cast("string"))), F.lit(2)).cast("int")
    return d.join(bounded(lines), "doc_id", "left").select(
        "doc_id", F.concat_ws("\n", "text", "lines").alias("text"), "lang", "source", split.alias("split")
    )


def ideal(planted_slots: DataFrame, split: int | None = None) -> DataFrame:
    """supplier, nation, customer: facts stated correctly at least once, outer-joined on the supplier."""
    s = planted_slots.where(F.col("kind") == "true")
    if split is not None:
        s = s.where(F.pmod(h32(F.concat(F.lit("split|"), F.col("doc_id").cast("string"))), F.lit(2)) == split)
    loc = s.where("f = 'loc'").select("supplier", F.col("value").alias("nation")).distinct()
    acct = s.where("f = 'acct'").select("supplier", F.col("value").alias("customer")).distinct()
    return loc.join(acct, "supplier", "full_outer")


def bare(key: Column) -> Column:
    """A supplier's name without its company suffix."""
    return F.regexp_replace(key, r"(?i)\s+corp(oration)?$", "")


# --- DuckDB twins -------------------------------------------------------------------------------

SQL_FACTS = """
SELECT 'loc' AS f, s_name AS supplier, n_name AS value FROM supplier JOIN nation ON s_nationkey = n_nationkey
UNION ALL
SELECT 'acct', s_name, c_name FROM (
  SELECT l_suppkey, o_custkey, row_number() OVER (PARTITION BY l_suppkey ORDER BY revenue DESC, o_custkey) AS rn FROM (
    SELECT l_suppkey, o_custkey, sum(CAST(l_extendedprice * (1 - l_discount) AS DECIMAL(18,4))) AS revenue
    FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY l_suppkey, o_custkey))
JOIN supplier ON l_suppkey = s_suppkey JOIN customer ON o_custkey = c_custkey WHERE rn = 1
"""


def _sql_sentence() -> str:
    cases = []
    for f, forms in SENTENCES.items():
        for i, form in enumerate(forms):
            cases.append(f"WHEN f = '{f}' AND template = {i} THEN replace(replace('{form}', '{{S}}', surface), '{{V}}', stated)")
    return "CASE " + " ".join(cases) + " END"


SQL_SLOTS = f"""
WITH facts AS ({SQL_FACTS}),
vals AS (SELECT f, value, row_number() OVER (PARTITION BY f ORDER BY value) - 1 AS at, count(*) OVER (PARTITION BY f) AS n
         FROM (SELECT DISTINCT f, value FROM facts)),
nd AS (SELECT count(*) AS n_docs FROM documents),
s0 AS (SELECT f, supplier, value, supplier || '|' || f || '|' || CAST(j AS VARCHAR) AS k
       FROM (SELECT *, unnest(range(0, {sql_h32("supplier || '|' || f || '|reps'")} % 12 + 1)) AS j FROM facts)),
s1 AS (SELECT *, CASE WHEN {sql_h32("k || '|kind'")} % 100 < 70 THEN 'true' WHEN {sql_h32("k || '|kind'")} % 100 < 80 THEN 'wrong'
            ELSE 'distractor' END AS kind,
          CASE WHEN {sql_h32("k || '|tmpl'")} % 10 < 4 THEN 0 WHEN {sql_h32("k || '|tmpl'")} % 10 < 7 THEN 1
            WHEN {sql_h32("k || '|tmpl'")} % 10 < 9 THEN 2 ELSE 3 END AS t0,
          {sql_h32("k || '|surf'")} % 10 AS sf, {sql_h32("k || '|doc'")} AS place, {sql_h32("k || '|wrong'")} AS w FROM s0),
s2 AS (SELECT s1.*, CASE WHEN kind = 'distractor' THEN 4 WHEN kind = 'wrong' AND t0 = 0 THEN 1 ELSE t0 END AS template,
          supplier || CASE WHEN sf < 4 THEN '' WHEN sf < 7 THEN ' Corp' ELSE ' Corporation' END AS surface,
          CASE WHEN w % n = vals.at THEN (w % n + 1) % n ELSE w % n END AS other_at, n_docs
       FROM s1 JOIN vals USING (f, value) CROSS JOIN nd),
s3 AS (SELECT s2.*, CASE WHEN kind = 'true' THEN s2.value ELSE o.value END AS stated,
          CAST(CASE WHEN template = 4 THEN 1 + 8 * (place % (n_docs // 8)) WHEN template = 3 THEN place % n_docs
            ELSE 8 * (place % (n_docs // 8)) END AS BIGINT) AS doc_id
       FROM s2 JOIN vals o ON o.f = s2.f AND o.at = s2.other_at),
slots AS (SELECT k, f, supplier, stated AS value, kind, template, surface, doc_id, {_sql_sentence()} AS sentence FROM s3)
"""

SQL_SPLIT = sql_h32("'split|' || CAST(doc_id AS VARCHAR)") + " % 2"

#: slots, ideal (both splits) and planted documents as common table expressions.
SQL_PLANTED = f"""{SQL_SLOTS},
lines AS (SELECT doc_id, string_agg(sentence, chr(10) ORDER BY k) AS lines FROM slots GROUP BY doc_id),
planted AS (SELECT d.doc_id, CASE WHEN lines IS NULL THEN text ELSE text || chr(10) || lines END AS text, lang, source,
              CAST({sql_h32("'split|' || CAST(d.doc_id AS VARCHAR)")} % 2 AS INTEGER) AS split
            FROM documents d LEFT JOIN lines ON lines.doc_id = d.doc_id),
loc AS (SELECT DISTINCT supplier, value AS nation FROM slots WHERE f = 'loc' AND kind = 'true'),
acct AS (SELECT DISTINCT supplier, value AS customer FROM slots WHERE f = 'acct' AND kind = 'true'),
ideal AS (SELECT coalesce(loc.supplier, acct.supplier) AS supplier, nation, customer
          FROM loc FULL JOIN acct ON loc.supplier = acct.supplier)
"""
