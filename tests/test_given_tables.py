import duckdb
import pytest

from corpusql import registry

TABLES = "nation customer supplier orders lineitem documents labels".split()


@pytest.fixture
def changed(tmp_path, sf):
    """A copy of the tables; give(table, SQL) replaces one."""
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"COPY (SELECT * FROM '{sf}/{t}.parquet') TO '{tmp_path}/{t}.parquet'")

    def give(table, sql):
        c.execute(f"COPY ({sql.format(t=f"'{sf}/{table}.parquet'")}) TO '{tmp_path}/{table}.parquet'")
        return str(tmp_path)

    return give


def check(spark, sf_dir, name):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    df = registry.queries()[name](spark, sf_dir)
    twin = c.execute(registry.oracle_sql()[name])
    got, want = sorted(map(tuple, df.collect()), key=str), sorted(twin.fetchall(), key=str)
    assert df.columns == [x[0] for x in twin.description] and got == want
    return got


def test_costs_follow_the_given_tables(spark, sf, changed):
    whole = check(spark, sf, "cost_table")
    assert len(whole) == 16
    part = check(spark, changed("documents", "SELECT * REPLACE (CASE WHEN doc_id % 3 > 0 THEN text END AS text) FROM {t}"), "cost_table")
    assert [r[:2] for r in part] == [r[:2] for r in whole] and part != whole
    none = check(spark, changed("supplier", "SELECT * FROM {t} WHERE s_suppkey < 0"), "cost_table")
    assert not none  # without facts no document can be asked for


def test_goodness_grid_measures_each_source(spark, sf, changed):
    df = registry.queries()["quality_goodness_grid"](spark, sf)
    assert {f.rsplit("/", 1)[1] for f in df.inputFiles()} == {"documents.parquet", "labels.parquet"}
    whole = check(spark, sf, "quality_goodness_grid")
    assert len(whole) % 30 == 0 and any(r[-1] == 0 for r in whole) and any(r[-1] > 0 for r in whole)
    odd = "CASE doc_id % 5 WHEN 0 THEN NULL WHEN 1 THEN 'Idiot, you moron!' WHEN 2 THEN 'idiots' ELSE text END AS text, CASE WHEN doc_id % 7 > 0 THEN source END AS source"
    part = check(spark, changed("documents", f"SELECT * REPLACE ({odd}) FROM {{t}}"), "quality_goodness_grid")
    assert part != whole and any(r[0] is None for r in part)
