from pyspark.sql import functions as F

from corpusql.catalog import supplier_catalog
from corpusql.extractors import base as B
from corpusql.extractors import weighted as wt
from corpusql.functions.staging import stage
from corpusql.plans import stats as ST
from corpusql.sources import planted as P


def test_versions_differ_as_named(spark):
    """On documents not trained on, precise has the highest precision, complete the highest recall."""
    sf = "/root/testdata/sf0.01"
    slots = stage(P.slots(spark, sf).where("f = 'loc'"), "slots")
    docs = stage(P.planted(spark, sf, slots), "planted")
    train, test = (docs.where(f"split = {i}").select("doc_id", "text") for i in (0, 1))
    half = F.pmod(P.h32(F.concat(F.lit("split|"), F.col("doc_id").cast("string"))), F.lit(2))
    facts = slots.where("kind = 'true'").select(F.col("supplier").alias("key"), "value", half.alias("split"))
    known = stage(facts.where("split = 0").drop("split").distinct(), "known")
    wanted = {tuple(r) for r in facts.where("split = 1").drop("split").distinct().collect()}
    seeds = known.orderBy(F.xxhash64("key"), "key", "value").limit(10)
    rel, tag = supplier_catalog().relations["located_in"], B.TAGGINGS["located_in"]
    three = wt.tune(wt.train_weighted(train, seeds, rel, tag), train, known)
    p, r = {}, {}
    for n, e in three.items():
        got = {tuple(x) for x in e.apply(test).select(P.bare(F.col("supplier")), "nation").distinct().collect()}
        p[n[14:]], r[n[14:]] = len(got & wanted) / len(got), len(got & wanted) / len(wanted)
    assert p["precise"] > p["balanced"] > p["complete"] and r["precise"] < r["balanced"] < r["complete"]
    cost = [e.cost for e in sorted(three.values(), key=lambda e: len(e.patterns))]
    assert cost == sorted(cost) and cost[0] > 1


def test_join_sizes_of_every_set_of_relations(spark):
    """Three relations: a query that needs two of them has a join size too."""
    raw = {}
    for name, keys in (("a", "xxy"), ("b", "xyy"), ("c", "xz")):
        rows = [(i, k, "v") for i, k in enumerate(keys)]
        raw[(name, "e"), "rest"] = spark.createDataFrame(rows, "doc_id long, key string, value string")
    got = ST.sample_joins(raw, [k for k, _ in raw])
    pick = lambda *names: tuple((n, "e", ST.FULL_SCAN) for n in names)
    assert got == {pick("a", "b"): 4, pick("a", "c"): 2, pick("b", "c"): 1, pick("a", "b", "c"): 2}
