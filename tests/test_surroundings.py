import json

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from corpusql.extractors.base import ArrowExtractor, regex_extractor
from corpusql.functions import udfs
from corpusql.operators import clean as C
from corpusql.sources import native as N
from corpusql.sources import readers
from corpusql.streaming import arrivals as A


def test_stream_extracts_what_batch_does(spark, tmp_path):
    rows = [(i, f"src {i % 2} mail a{i}@mail1.example.com and again a{i}@mail1.example.com", f"s{i % 2}", f"2024-01-0{i + 1} 10:00:00") for i in range(6)]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string, t string").select("doc_id", "text", "source", F.to_timestamp("t").alias("ts"))
    d.repartition(3).write.parquet(str(tmp_path / "in"))
    ex = N.source_extractor("email")
    q = A.extract_stream(A.read_arrivals(spark, str(tmp_path / "in")), ex, str(tmp_path / "out"), str(tmp_path / "cp"))
    q.awaitTermination(120)
    assert sorted(map(tuple, spark.read.parquet(str(tmp_path / "out")).collect())) == sorted(map(tuple, ex.apply(d).collect()))
    v = A.RunningVote(str(tmp_path / "votes"), ("source",), "email")
    q = v.start(ex.apply(A.read_arrivals(spark, str(tmp_path / "in"))), str(tmp_path / "cp2"))
    q.awaitTermination(120)
    assert sorted(map(tuple, v.current(spark).collect())) == sorted(map(tuple, C.vote(ex.apply(d), ("source",), ("email",)).collect()))
    assert A.hit_rates(d, ["again"], "2 days").agg(F.sum("hits")).first()[0] == 6
    same = A.deduplicated(A.read_arrivals(spark, str(tmp_path / "in")))
    assert same.isStreaming


def test_sessions_and_as_of(spark):
    e = spark.createDataFrame([("u", "2024-01-01 10:00:00"), ("u", "2024-01-01 10:20:00"), ("u", "2024-01-01 12:00:00")], "u string, t string").select("u", F.to_timestamp("t").alias("ts"))
    assert sorted(r["n"] for r in A.sessions(e, "u").collect()) == [1, 2]
    a = spark.createDataFrame([(1, "2024-01-01 09:00:00"), (2, "2024-01-02 11:00:00"), (3, "2024-01-05 00:00:00")], "doc_id long, t string").select("doc_id", F.to_timestamp("t").alias("ts"))
    s = spark.createDataFrame([("2024-01-01 10:00:00", 1.0), ("2024-01-02 10:00:00", 2.0), ("2024-01-02 12:00:00", 3.0)], "t string, value double").select(F.to_timestamp("t").alias("ts"), "value")
    assert {r["doc_id"]: r["value"] for r in A.as_of(a, s).collect()} == {1: None, 2: 2.0, 3: 3.0}


def test_readers(spark, tmp_path):
    d = spark.createDataFrame([(1, 'a "q" b\nc'), (2, "x")], "doc_id long, text string")
    for fmt in ("parquet", "json", "orc"):
        d.write.format(fmt).save(str(tmp_path / fmt))
        assert sorted(map(tuple, readers.read_collection(spark, str(tmp_path / fmt), fmt).collect())) == sorted(map(tuple, d.collect()))
    d.write.option("header", True).option("escape", '"').csv(str(tmp_path / "csv"))
    assert readers.read_collection(spark, str(tmp_path / "csv"), "csv").count() == 2
    (tmp_path / "t").mkdir()
    (tmp_path / "t" / "a.html").write_text("<p>Hi <b>there</b></p><script>x<y</script>")
    assert readers.read_collection(spark, str(tmp_path / "t"), "html").first()["text"] == "Hi there"
    assert readers.read_collection(spark, str(tmp_path / "t"), "text").count() == 1
    readers.write_tuples(d, str(tmp_path / "o"), "doc_id")
    readers.run_only(d)


def test_user_functions(spark):
    udfs.register(spark)
    got = spark.sql("SELECT m.value, m.start FROM VALUES ('ab 12 cd 345') t(x), LATERAL find_pattern(x, '[0-9]+') m ORDER BY start").collect()
    assert [tuple(r) for r in got] == [("12", 3), ("345", 9)]
    v = spark.createDataFrame([("k", "b"), ("k", "a"), ("k", "b"), ("l", "z"), ("l", "y")], "k string, v string")
    v.createOrReplaceTempView("votes_in")
    assert {tuple(r) for r in spark.sql("SELECT k, majority_vote(v) FROM votes_in GROUP BY k").collect()} == {("k", "b"), ("l", "y")}
    e = spark.createDataFrame([([1.0, 0.0], [0.0, 2.0]), ([1.0, 1.0], [2.0, 2.0])], "a array<float>, b array<float>")
    assert [round(r[0], 5) for r in e.select(udfs.vector_cosine("a", "b")).collect()] == [0.0, 1.0]


def test_user_extractors(spark):
    d = spark.createDataFrame([(1, "k1=v1 k2=v2"), (2, None)], "doc_id long, text string")
    fn = lambda t: [(*p.split("="), 0.5) for p in t.split()]
    got = ArrowExtractor("mine", "r", ("k",), ("v",), function=fn).apply(d)
    assert [tuple(r) for r in got.collect()] == [(1, "k1", "v1", 0.5), (1, "k2", "v2", 0.5)]
    assert regex_extractor("r", "doc", "v", r"v\d", keys={"doc": "doc_id"}).apply(d).count() == 2


@pytest.mark.parametrize("name", ["extract_license", "vote_license_by_source", "source_view_outer", "token_df_top", "phrase_hits", "w07", "w22", "w33", "null_rule", "spearman_plans", "cost_table", "tone_extract_pr", "similar_keys_pairs", "entity_groups"])
def test_queries_equal_their_sql(spark, sf, name):
    import duckdb

    c = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        c.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    got = entry.queries()[name](spark, sf)
    want = c.execute(entry.oracle_sql()[name])
    cols = [d[0] for d in want.description]
    norm = lambda rows: sorted(json.dumps([round(x, 6) if isinstance(x, float) else x for x in r], default=str) for r in rows)
    assert sorted(cols) == sorted(got.columns)
    assert norm(map(tuple, got.select(*cols).collect())) == norm(want.fetchall())


def test_entry_and_registry(spark):
    assert set(entry.oracle_sql()) <= set(entry.queries()) and len(entry.queries()) > 100
