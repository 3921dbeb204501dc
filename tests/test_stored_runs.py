import duckdb
import pytest

from corpusql import registry

NAMES = ["choice_percent", "estimate_errors_fixed", "goodness_cube", "spearman_plans"]


def check(spark, sf_dir, name):
    c = duckdb.connect()
    c.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{sf_dir}/lineitem.parquet'")
    df = registry.queries()[name](spark, sf_dir)
    twin = c.execute(registry.oracle_sql()[name])
    key = lambda r: [(x is None, x) for x in r]
    got, want = sorted(map(tuple, df.collect()), key=str), sorted(twin.fetchall(), key=str)
    assert df.columns == [x[0] for x in twin.description] and list(map(key, got)) == list(map(key, want))
    return df, got


@pytest.mark.parametrize("name", NAMES)
def test_stored_runs_are_read_from_lineitem(spark, sf, name):
    df, got = check(spark, sf, name)
    assert got and any(f.endswith("lineitem.parquet") for f in df.inputFiles())


@pytest.mark.parametrize("name", NAMES)
def test_stored_runs_with_nulls_and_zeros(spark, tmp_path, sf, name):
    c = duckdb.connect()
    odd = "CASE WHEN l_orderkey % 7 = 0 THEN NULL WHEN l_orderkey % 11 = 0 THEN 0 ELSE l_extendedprice END AS l_extendedprice"
    zero = "CASE WHEN l_linenumber = 3 THEN 0 WHEN l_orderkey % 13 = 0 THEN NULL ELSE l_quantity END AS l_quantity"
    less = "CASE WHEN l_orderkey % 5 = 0 THEN NULL ELSE l_discount END AS l_discount, nullif(l_suppkey, 1) AS l_suppkey"
    c.execute(f"COPY (SELECT * REPLACE ({odd}, {zero}, {less}) FROM '{sf}/lineitem.parquet') TO '{tmp_path}/lineitem.parquet'")
    assert check(spark, str(tmp_path), name)[1]


def test_rank_correlation_of_each_supplier(spark, tmp_path):
    """Prices against quantities by hand: agreeing, opposed, tied, with one rank, with one line."""
    lines = {1: [(1, 10), (2, 20), (3, 30)], 2: [(1, 30), (2, 20), (3, 10)], 3: [(1, 10), (1, 20), (2, 20)], 4: [(5, 10), (5, 20)], 5: [(1, 10)]}
    rows = ", ".join(f"({k}::BIGINT, 1, {q}::DOUBLE, {p}::DOUBLE, 0.05::DOUBLE)" for k, each in lines.items() for q, p in each)
    duckdb.connect().execute(f"COPY (FROM (VALUES {rows}) t(l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount)) TO '{tmp_path}/lineitem.parquet'")
    got = check(spark, str(tmp_path), "spearman_plans")[1]
    assert got == [(1, 1.0, 3), (2, -1.0, 3), (3, 0.5, 3), (4, None, 2), (5, None, 1)]
