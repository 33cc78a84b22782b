"""Every registered core query against its DuckDB twin on the smallest tables."""

import os

import duckdb
import pytest

import __spark_entry__ as entry

NAMES = sorted(n for n in entry.core.QUERIES)
@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for file in os.listdir(sf):
        con.execute(f"CREATE VIEW {file.split('.')[0]} AS SELECT * FROM '{sf}/{file}'")
    return con


def plain(rows, columns):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    clean = lambda v: None if v is None or v != v else round(v, 6) if isinstance(v, float) else v
    return sorted(str([clean(r[i]) for i in order]) for r in rows)


@pytest.mark.parametrize("name", NAMES)
def test_twin(spark, sf, duck, name):
    found = entry.queries()[name](spark, sf)
    rows = [tuple(r) for r in found.collect()]
    text = entry.oracle_sql().get(name)
    if text is None:
        return
    cursor = duck.execute(text)
    columns = [c[0] for c in cursor.description]
    assert sorted(columns) == sorted(found.columns)
    assert plain(rows, found.columns) == plain(cursor.fetchall(), columns)


def test_joins_are_over_whole_tables(spark, sf):
    assert sum(r["n"] for r in entry.queries()["s_join_inner"](spark, sf).collect()) == spark.read.parquet(f"{sf}/lineitem.parquet").count()


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_measured_counts(spark):
    """Sizes that the blueprint gives for the second scale."""
    from spanjoin.queries import QUERIES

    base = "/root/testdata/sf0.01"
    for name, wanted in (("ws2", 40), ("ws3", 191), ("wd2", 461), ("w_spoken_line", 166), ("w_near", 885), ("w_near_1", 463), ("w_fit", 67), ("w_cite", 1787), ("w_q1_headings", 150), ("w_mix2", 77)):
        assert QUERIES[name](spark, base).count() == wanted, name
