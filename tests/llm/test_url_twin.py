import random

import duckdb
from pyspark.sql import functions as F

from corpusql.llm import url_templates as ut
from corpusql.llm.oracles import OP9


def twin(rows):
    with duckdb.connect() as c:
        c.execute("CREATE TABLE pages(page_id BIGINT, url VARCHAR)")
        if rows:
            c.executemany("INSERT INTO pages VALUES (?, ?)", rows)
        return sorted(c.execute(OP9).fetchall(), key=str)


def test_url_verdicts_equal_the_sql_twin(spark):
    """Trees of several levels over hosts with and without rules, repeated rows, odd urls and an empty table."""
    rnd = random.Random(5)
    hosts = [f"{a}.{b}" for a in ("x", "y.z", "w") for b in ("a.net", "example.net", "example.com", "good.org", "plain.city")] + ["net", ""]
    top = ["en", "de", "fr", "ads", "p", "q"]
    urls = [None, "", "no scheme", "http://", "HTTP://A.Example.NET/EN/", "http://x.a.net/a\nb/c?d", "a://b://c/d"]
    for i in range(1500):
        segs = [rnd.choice(top), rnd.choice(["a", "b", str(i)]), str(rnd.randrange(40)), *["deep"] * rnd.randrange(4)][: rnd.randrange(6)]
        urls.append(f"http://{rnd.choice(hosts)}/{'/'.join(segs)}{rnd.choice(['', '/', '?k=1', '#f'])}")
    rows = list(enumerate(urls + urls[:50]))
    for some in (rows, []):
        got = ut.judge(spark.createDataFrame(some, "page_id long, url string")).collect()
        assert sorted(map(tuple, got), key=str) == twin(some)
    assert {r[4] for r in twin(rows) if r[3] is None} == {"allow", "block"}


def test_plan_of_the_tree_does_not_grow_with_its_depth(spark):
    """A level refers to the one before three times; planned in one piece, the copies of five levels filled the driver."""
    rows = [(h, f"/{a}/{b}/c/{i}/e/f", 9, i % 2, 0) for h in ("x", "y") for a in "pq" for b in "rs" for i in range(6)]
    paths = spark.createDataFrame(rows, "host string, path string, n long, blocked long, allowed long")
    leaves = {d: ut.template_tree(paths, ut.TreeParams(depth=d))._jdf.queryExecution().analyzed().collectLeaves().size() for d in (1, 5)}
    assert leaves[5] == leaves[1]


def test_paths_of_one_large_template_are_split(spark):
    """Nearly all paths have one host and template: their join with the template's counts is dealt to several tasks."""
    conf = {
        "spark.sql.adaptive.coalescePartitions.enabled": "false", "spark.sql.adaptive.advisoryPartitionSizeInBytes": "16k",
        "spark.sql.adaptive.skewJoin.skewedPartitionThresholdInBytes": "16k", "spark.sql.adaptive.skewJoin.skewedPartitionFactor": "1.5",
    }
    was = {k: spark.conf.get(k) for k in conf}
    for k, v in conf.items():
        spark.conf.set(k, v)
    try:
        i = F.col("id")
        tree = ut.stage(spark.range(0, 40_000, 1, 4).select(
            F.when(i < 39_000, F.lit("hot")).otherwise(F.concat(F.lit("h"), i)).alias("host"), F.concat(F.lit("/p/"), F.xxhash64("id")).alias("path"),
            F.lit(2).cast("long").alias("n"), F.lit(1).cast("long").alias("blocked"), F.lit(0).cast("long").alias("allowed"),
            F.lit(0.9).alias("rate"), F.lit(0).cast("long").alias("known"), F.lit("/p/*").alias("template"),
        ), "tree")
        bad = ut.rejected(tree, ut.TreeParams())
        assert len(bad.collect()) == bad.select("path").distinct().count() == 39_000
        assert "SortMergeJoin(skew=true)" in bad._jdf.queryExecution().executedPlan().toString()
    finally:
        for k, v in was.items():
            spark.conf.set(k, v)
