"""Queries that return a row for each pair: no pair is left out, and the work is shared by many tasks."""

import pytest
from pyspark.sql import functions as F

from mergewise.queries.all import QUERIES

SF = "/root/testdata/sf0.001"


def test_null_safe_pairs_at_any_key_distance(spark):
    rows = [(r["c_custkey"], r["c_nationkey"] if r["c_custkey"] % 5 else None) for r in spark.read.parquet(f"{SF}/customer.parquet").collect()]
    got = [tuple(r) for r in QUERIES["join_null_safe"](spark, SF).collect()]
    assert sorted(got) == sorted((a, b) for a, m in rows for b, n in rows if a < b and m == n)
    assert max(b - a for a, b in got) >= 50


@pytest.mark.parametrize("name", ["ej_parts_fine", "ej_deep_fine"])
def test_candidates_of_small_sites_come_from_many_tasks(spark, name):
    df = QUERIES[name](spark, "/root/testdata/sf0.01")
    assert "round(" not in df._jdf.queryExecution().optimizedPlan().toString().split("Join")[0]
    assert df.select(F.spark_partition_id()).distinct().count() >= spark.sparkContext.defaultParallelism
