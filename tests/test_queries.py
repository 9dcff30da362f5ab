"""All registered queries against DuckDB on the smallest tables."""

import math

import duckdb
import pytest

import __spark_entry__ as entry
from nearstring import queries
from nearstring.sources.workloads import fixture

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con(small):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    return c


def plain(row):
    return tuple(round(v, 9) if isinstance(v, float) and not math.isnan(v) else v for v in row)


@pytest.mark.parametrize("name", sorted(queries.QUERIES))
def test_query(spark, small, con, name):
    df = queries.QUERIES[name](spark, small)
    rows = sorted(map(repr, map(plain, df.collect())))
    if name not in queries.ORACLES:
        assert rows
        return
    found = con.sql(queries.ORACLES[name])
    assert sorted(found.columns) == sorted(df.columns)
    at = [found.columns.index(c) for c in df.columns]
    assert rows == sorted(repr(plain(r[i] for i in at)) for r in found.fetchall())


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_error_fixtures_hold_every_row(spark, medium):
    for name, table in (("typo_parts", "part"), ("customers", "customer"), ("typo_customers", "customer"), ("geo_addresses", "customer")):
        assert fixture(spark, medium, name).count() == spark.read.parquet(f"{medium}/{table}.parquet").count()
    assert queries.QUERIES["approx_left_join"](spark, medium).where("id2 % 5 <> 4").count() > 0


def test_probes_grow_with_the_input(spark, medium):
    ids = {r.id for r in fixture(spark, medium, "short_names").collect()}
    assert {r.id for r in fixture(spark, medium, "probe_set").collect()} == {i for i in ids if i % 100 == 0}


def test_fixtures_hold_every_text(spark, medium):
    for name, table in (("short_names", "documents"), ("mid_concat", "documents"), ("wide_uniform", "documents"), ("page_titles", "pages")):
        assert fixture(spark, medium, name).count() == spark.read.parquet(f"{medium}/{table}.parquet").count()


def test_letters_of_the_tables_are_known(medium):
    found = set()
    for table, column in (("documents", "text"), ("pages", "html")):
        for (t,) in duckdb.sql(f"SELECT {column} FROM '{medium}/{table}.parquet'").fetchall():
            found |= {c for c in t or "" if ord(c) > 126 or c in map(chr, queries.CONTROLS)}
    assert found <= set(queries.LETTERS) and len(queries.LETTERS) == len(queries.CONTROLS)


def test_worked_examples_read_a_given_table(spark, medium):
    df = queries.QUERIES["worked_examples"](spark, medium)
    assert any("documents.parquet" in f for f in df.inputFiles())
    values = {r.what: r.value for r in df.collect()}
    names = fixture(spark, medium, "short_names").where("s is not null").count()
    assert values["distance"] >= 2 * names and values["grams of 2"] - values["grams of 1"] >= 2 * names
