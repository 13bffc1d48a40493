"""Registered queries at the smallest size against their SQL, and the entry contract."""

import os

import duckdb
import pytest

import __spark_entry__ as entry
from mergewise.queries.all import QUERIES, SQL

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.sql(f"create view {f.split('.')[0]} as select * from '{SF}/{f}'")
    return con


def canon(columns, rows):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    show = lambda v: "null" if v is None else f"{v:.6f}" if isinstance(v, float) else str(v)
    return sorted(columns), sorted(tuple(show(r[i]) for i in order) for r in rows)


@pytest.mark.parametrize("name", sorted(SQL))
def test_matches_sql(spark, duck, name):
    got, want = QUERIES[name](spark, SF), duck.sql(SQL[name])
    assert canon(got.columns, got.collect()) == canon(want.columns, want.fetchall())


def test_entry(spark):
    assert entry.entry(spark).count() == 23
    assert set(entry.oracle_sql()) <= set(entry.queries())
