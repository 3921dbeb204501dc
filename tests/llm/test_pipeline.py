import re

import corpus_pipeline as cp
from corpusql.llm import host_rules as hr
from corpusql.llm import registry

from .helpers import components, near_links, shingles


def test_stages_take_effect_one_after_another(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    cols, before = docs.columns, docs.count()
    for i, (name, step) in enumerate(cp.STAGES):
        given = {r["doc_id"]: r["text"] for r in docs.collect()}
        step(spark, docs, sf).write.parquet(str(tmp_path / str(i)))
        docs = spark.read.parquet(str(tmp_path / str(i)))
        got = {r["doc_id"]: r for r in docs.collect()}
        if name == "quality":
            bad = {r["doc_id"] for r in hr.judge(spark.read.parquet(f"{sf}/documents.parquet")).where("not kept").collect()}
            assert set(got) == set(given) - bad and bad
        if name == "near_dedup":
            sets = {k: shingles(t, 5) for k, t in given.items()}
            comp = components(sets, near_links(sets))
            assert set(got) == {k for k, c in comp.items() if k == c}
        if name == "decontaminate":
            items = [" ".join(re.findall(r"[^\W_]+", r["text"].lower())) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
            text = lambda t: " ".join(re.findall(r"[^\W_]+", t.lower()))
            hit = {k for k, t in given.items() if any(x in text(t) for x in items)}
            assert not hit & set(got) and len(set(given) - set(got)) <= len(hit) + 2
        if name == "secrets":
            assert set(got) == set(given) and not any(re.search(r"AKIA[A-Z0-9]{16}|[0-9a-f]{24}", r["text"]) for r in got.values())
        if name == "packing":
            assert set(got) == set(given) and all(r["batch"] >= 0 for r in got.values())
        else:
            assert docs.columns == cols
    assert len(got) < before
    run = {r["doc_id"]: r["length"] for r in cp.run(spark, sf).collect()}
    assert run == {k: r["length"] for k, r in got.items()}


def test_every_operator_is_registered():
    names = registry.queries()
    assert sorted(int(re.match(r"op(\d+)_", n)[1]) for n in names) == list(range(1, 11))
