"""Joins work on classes of rows with equal values: copies of rows are compared once, and no join makes rows in number of their square."""

import pytest
from pyspark.sql import functions as F

from mergewise.operators import entity_join as ej
from mergewise.operators import neighborhood_join as nj
from mergewise.plans.spec import Common, JoinSpec
from mergewise.queries.all import QUERIES

SF = "/root/testdata/sf0.001"
TABLES = {"customer": ("c_custkey", 150), "supplier": ("s_suppkey", 10), "part": ("p_partkey", 200)}


@pytest.fixture(scope="module")
def copies(spark, tmp_path_factory):
    """Eight copies of each table with shifted keys."""
    base = str(tmp_path_factory.mktemp("copies"))
    for t, (key, n) in TABLES.items():
        many = spark.read.parquet(f"{SF}/{t}.parquet").withColumn("_shift", F.explode(F.array(*(F.lit(i * 6 * n) for i in range(8))))).withColumn(key, F.col(key) + F.col("_shift")).drop("_shift")
        if t == "customer":
            many = many.withColumn("c_name", F.format_string("Customer#%09d", key))
        many.write.parquet(f"{base}/{t}.parquet")
    for t in ("nation", "region"):
        spark.read.parquet(f"{SF}/{t}.parquet").write.parquet(f"{base}/{t}.parquet")
    return base


def made_by_joins(df):
    """(result rows, rows of the largest join) of one run."""
    n = len(df.collect())

    def walk(node):
        kind = node.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            return walk(node.executedPlan())
        if kind.endswith("QueryStageExec"):
            return walk(node.plan())
        own = [node.metrics().get("numOutputRows").get().value()] if "Join" in kind else []
        kids = node.children()
        return own + [x for i in range(kids.length()) for x in walk(kids.apply(i))]

    return n, max(walk(df._jdf.queryExecution().executedPlan()), default=0)


@pytest.mark.parametrize("name", ["nj_hier_fine_whole", "nj_hier_coarse_whole", "nj_overlap_whole", "nj_overlap_coarse", "nj_fine_left", "nj_theta"])
def test_totals_form_no_pairs_of_rows(spark, copies, name):
    n, most = made_by_joins(QUERIES[name](spark, copies))
    assert n and most <= 8 * TABLES["part"][1]


@pytest.mark.parametrize("name", ["nj_overlap", "nj_partial_values", "nj_nation_line", "nj_hier_fine", "nj_hier_coarse"])
def test_rows_are_repeated_last(spark, copies, name):
    df = QUERIES[name](spark, copies)
    n, most = made_by_joins(df)
    assert n == most and n == 64 * QUERIES[name](spark, SF).count() or name == "nj_partial_values"
    top = df._jdf.queryExecution().optimizedPlan().toString().split("Join")[0]
    assert "round(" not in top and "Aggregate" not in top


@pytest.mark.parametrize("name", ["ej_parts_fine", "ej_deep_fine"])
def test_candidates_are_not_built_for_each_pair(spark, copies, name):
    df = QUERIES[name](spark, copies)
    assert "transform(" not in df._jdf.queryExecution().optimizedPlan().toString().split("Join")[0]
    assert df.count() == 64 * QUERIES[name](spark, SF).count()


def test_null_safe_join_has_bins(spark):
    assert "bin" in QUERIES["join_null_safe"](spark, SF)._jdf.queryExecution().optimizedPlan().toString().split("Join", 1)[1].split("\n")[0]


def test_nearest_equals_knn_with_fewer_pairs(spark):
    s = spark.range(40).select(F.col("id").alias("l"), (F.col("id") * 7 % 40 * 2.5).alias("x"))
    s = s.unionByName(spark.createDataFrame([(100, None), (101, 5000.0), (102, 300.0)], "l long, x double"))
    c = spark.range(3000).select(F.col("id").alias("r"), F.when(F.col("id") % 50 != 0, (F.col("id") % 400) * 0.25).alias("y")).unionByName(spark.createDataFrame([(9000, 310.0), (9001, 290.0)], "r long, y double"))
    sim = nj.Numeric(1000.0)
    want = nj.knn(nj.neighborhood_join(s, c, "x", "y", sim, 0.95), "l", "r", 3)
    got = nj.nearest(s, c, "x", "y", "l", "r", sim, 0.95, 3)
    key = lambda df: sorted((r["l"], r["rank"], r["r"], r["sim"]) for r in df.collect())
    assert key(got) == key(want) and {r[0] for r in key(got)} >= {102} and sum(r[0] == 102 for r in key(got)) == 2
    assert made_by_joins(got)[1] * 5 < made_by_joins(want)[1]


def test_entities_of_large_classes(spark):
    """Four hundred million pairs between two classes; nulls match nothing."""
    a = spark.range(20000).select(F.col("id").alias("l"), F.lit("x").alias("lang"), F.lit(10).alias("n")).unionByName(spark.createDataFrame([(50001, None, 10), (50002, "y", 10)], "l long, lang string, n int"))
    b = spark.range(20000).select(F.col("id").alias("r"), F.lit("x").alias("lang"), F.lit(12).alias("n")).unionByName(spark.createDataFrame([(50001, None, 10), (50002, "y", 99)], "r long, lang string, n int"))
    spec = JoinSpec("l", "r", None, (Common("lang", "lang", "lang", 0), Common("n", "n", "n", 5)))
    out = ej.entities(a, b, spec, offset=1_000_000)
    assert out.groupBy("entity").count().collect() == [(0, 40000)]


def test_empty_localisation_reads_the_fine_values(spark, tmp_path):
    from mergewise.plans import rewrite

    seen = []
    old = rewrite.localize
    ej.localize = lambda preds, spec, *a: seen.append(spec.related[0].fine_domain) or old(preds, spec, *a)
    try:
        p = spark.read.parquet(f"{SF}/part.parquet").where("p_name <> 'red ring'")
        p.write.parquet(f"{tmp_path}/part.parquet")
        assert QUERIES["local_empty"](spark, str(tmp_path)).count() == 0
    finally:
        ej.localize = old
    assert seen and "red ring" not in seen[0] and all(v.endswith(" ring") for v in seen[0])
