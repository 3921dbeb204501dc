import duckdb
import pytest

from corpusql import registry, workload_runs
from corpusql.plans.execute import execute
from corpusql.plans.optimizer import extract_then_query
from corpusql.sources import native as N

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


def rows(got):
    return sorted(tuple("" if x is None else x for x in r) for r in got)


@pytest.mark.parametrize("name", ["scan_w02", "scan_w05", "scan_w15", "scan_w25", "scan_w27", "scan_w33", "probe_w03", "probe_w24", "probe_w10"])
def test_runs_equal_their_twins(spark, sf, con, name):
    df = registry.queries()[name](spark, sf)
    twin = con.execute(registry.oracle_sql()[name])
    assert df.columns == [c[0] for c in twin.description] and rows(df.collect()) == rows(twin.fetchall())


def test_kept_scans_equal_fresh_ones(spark, sf):
    e, consts = workload_runs._engine(spark.sparkContext.applicationId, spark, sf)
    q = e.parse(workload_runs.statement("w07", consts))
    plan = extract_then_query(q, e.catalog, workload_runs.LISTED)
    kept, e.memo = e.memo, None
    try:
        fresh = execute(e, q, plan, reconcile_constants=True)
    finally:
        e.memo = kept
    again = execute(e, q, plan, reconcile_constants=True)
    assert rows(fresh.df.collect()) == rows(again.df.collect()) and fresh.n_docs == again.n_docs and fresh.unit_seconds == again.unit_seconds > 0
    assert set(fresh.n_docs.values()) == {N.documents(spark, sf).count()}


def test_every_workload_query_has_a_run():
    found = registry.oracle_sql()
    assert {f"scan_w{i:02d}" for i in range(1, 34)} <= set(found) and {f"probe_{n}" for n in workload_runs.PROBED} <= set(found)
