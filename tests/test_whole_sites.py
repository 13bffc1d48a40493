"""Queries over whole sites: every row takes part, counted by plain Python."""

import collections

import pytest
from pyspark.sql import functions as F

from mergewise.queries.all import QUERIES

SF = "/root/testdata/sf0.001"


def rows(spark, table, *cols):
    return [tuple(r) for r in spark.read.parquet(f"{SF}/{table}.parquet").select(*cols).collect()]


@pytest.mark.parametrize("name", ["nj_hier_fine_whole", "nj_hier_coarse_whole", "nj_overlap_whole"])
def test_hierarchy_joins_both_halves_whole(spark, name):
    parts = [(k, v.split(" ")[1]) for k, v in rows(spark, "part", "p_partkey", "p_name")]
    want = {a: [b for b, m in parts if b % 2 and m == n] for a, n in parts if a % 2 == 0}
    got = {r["ak"]: (r["partners"], r["total"]) for r in QUERIES[name](spark, SF).collect()}
    assert got == {a: (len(b), sum(b)) for a, b in want.items() if b}


@pytest.mark.parametrize("name", ["nj_hier_fine", "nj_hier_coarse", "nj_overlap"])
def test_hierarchy_rows_are_whole(spark, name):
    parts = [(k, v.split(" ")[1]) for k, v in rows(spark, "part", "p_partkey", "p_name")]
    want = {(a, b) for a, n in parts if a % 2 == 0 for b, m in parts if b % 2 and m == n}
    assert {(r["ak"], r["bk"]) for r in QUERIES[name](spark, SF).select("ak", "bk").collect()} == want


def test_counted_pairs_cover_all_rows(spark):
    orders = collections.Counter(v for (v,) in rows(spark, "orders", "o_orderpriority"))
    got = {(r["lp"], r["rp"]): r["pairs"] for r in QUERIES["nj_priority_gaps"](spark, SF).collect()}
    assert all(got[v, v] == n * n for v, n in orders.items())
    names = collections.Counter(v for (v,) in rows(spark, "part", "p_name"))
    got = {(r["an"], r["bn"]): r["pairs"] for r in QUERIES["nj_levenshtein"](spark, SF).collect()}
    assert all(got[v, v] == n * n for v, n in names.items())


def test_every_customer_takes_part(spark):
    sup, cus = rows(spark, "supplier", "s_suppkey", "s_nationkey"), rows(spark, "customer", "c_custkey", "c_nationkey")
    got = {tuple(r) for r in QUERIES["nj_alpha_one"](spark, SF).collect()}
    assert got == {(s, c) for s, m in sup for c, n in cus if m == n}
    assert QUERIES["nj_theta"](spark, SF).agg(F.sum("pairs")).first()[0] == sum(abs(m - n) <= 2 for _, m in sup for _, n in cus)
    assert QUERIES["set_union_all"](spark, SF).count() == len(sup) + len(cus)
