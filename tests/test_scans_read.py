import pytest

from corpusql import registry, workload_runs
from corpusql.extractors.literal import LiteralExtractor
from corpusql.plans.optimizer import extract_then_query


@pytest.mark.parametrize("name", ["scan_w06", "scan_w23", "scan_w29"])
def test_each_scan_reads_the_documents(spark, sf, monkeypatch, name):
    """Whatever has been asked before: relations kept by an earlier scan answered these without a document."""
    registry.queries()["scan_w25"](spark, sf)
    registry.queries()["scan_w27"](spark, sf)
    read, apply = [], LiteralExtractor.apply
    monkeypatch.setattr(LiteralExtractor, "apply", lambda self, docs: (read.append(docs.inputFiles()), apply(self, docs))[1])
    registry.queries()[name](spark, sf)
    assert read and all(any(f.endswith("documents.parquet") for f in files) for files in read)


def test_an_engine_may_still_keep_scans(spark, sf, monkeypatch):
    e, consts = workload_runs._engine(spark.sparkContext.applicationId, spark, sf)
    q = e.parse(workload_runs.statement("w27", consts))
    plan = extract_then_query(q, e.catalog, workload_runs.LISTED)
    monkeypatch.setattr(e, "memo", {})
    first = e.run(q, plan, reconcile_constants=True)
    again = e.run(q, plan, reconcile_constants=True)
    assert len(e.memo) == 1 and again.n_docs == first.n_docs
    assert sorted(map(tuple, first.df.collect())) == sorted(map(tuple, again.df.collect()))


def test_scans_wait_for_no_index(spark, sf, monkeypatch):
    built, build = [], workload_runs.S.build_index
    monkeypatch.setattr(workload_runs.S, "build_index", lambda docs: (built.append(1), build(docs))[1])
    workload_runs._engine.cache_clear()
    registry.queries()["scan_w29"](spark, sf)
    assert not built
    registry.queries()["probe_w04"](spark, sf)
    assert built == [1]
