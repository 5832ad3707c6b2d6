"""Every registered query against its SQL, as the driver compares them: columns by name, rows in any order."""

import decimal

import duckdb
import pytest

import __spark_entry__
from patmine.catalog import ORACLES, QUERIES

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for name in TABLES:
        con.sql(f"CREATE VIEW {name} AS SELECT * FROM '{SF}/{name}.parquet'")
    return con


def plain(v):
    if isinstance(v, decimal.Decimal):
        return int(v) if v == int(v) else float(v)
    return round(v, 9) if isinstance(v, float) else v


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_its_sql(spark, duck, name):
    df = QUERIES[name](spark, SF)
    columns = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=str)
    rel = duck.sql(ORACLES[name])
    assert sorted(rel.columns) == columns
    at = [rel.columns.index(c) for c in columns]
    assert sorted((tuple(plain(row[i]) for i in at) for row in rel.fetchall()), key=str) == got


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLES)))
def test_query_without_sql_runs(spark, name):
    assert QUERIES[name](spark, SF).columns


def test_late_rows_are_dropped_and_counted(spark):
    row = QUERIES["stream_late_rows"](spark, SF).first()
    assert 0 < row["n_late"] < row["n_rows"]


def test_ceilings_bound_supports(spark):
    for r in QUERIES["ceiling_compare"](spark, SF).collect():
        assert r["list_ceiling"] >= r["ceiling"] >= r["isup"]


def test_sweep_keeps_at_least_what_the_cascade_keeps(spark):
    live = {(r["pid"], r["u"]): r["n"] for r in QUERIES["space_cascade"](spark, SF).collect()}
    for r in QUERIES["space_dag_sweep"](spark, SF).collect():
        assert r["n"] >= live.get((r["pid"], r["u"]), 0)


def test_entry_and_registry(spark):
    assert __spark_entry__.entry(spark).count() == 20
    assert set(QUERIES) <= set(__spark_entry__.queries()) and set(ORACLES) <= set(__spark_entry__.oracle_sql())


def test_sizes_of_the_best_patterns_have_no_limit(spark):
    sizes = {r["n_edges"]: r["n"] for r in QUERIES["size_distribution"](spark, SF).collect()}
    assert sum(sizes.values()) == 50 and max(sizes) > 3
