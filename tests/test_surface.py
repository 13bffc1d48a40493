"""Sources, streams with late records, n-ary joins and other library pieces."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from mergewise.operators import entity_join as ej
from mergewise.operators import measures as ms
from mergewise.operators import relational as rl
from mergewise.plans.spec import Hierarchy, KnowledgeBase
from mergewise.sources import readers as rd
from mergewise.sources import workloads as wl
from mergewise.streaming import streams as st


def test_late_records_are_dropped(spark, tmp_path):
    t0 = dt.datetime(2024, 1, 1)
    batches = [[(1, t0, "a"), (2, t0 + dt.timedelta(hours=5), "a")], [(4, t0 + dt.timedelta(hours=9), "a")], [(3, t0 + dt.timedelta(minutes=1), "a")], [(5, t0 + dt.timedelta(hours=20), "a")]]
    for i, rows in enumerate(batches):
        spark.createDataFrame(rows, "event_id long, ts timestamp, event_type string").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    schema = spark.read.parquet(str(tmp_path / "in")).schema
    stream = rd.stream_parquet(spark, str(tmp_path / "in"), schema, files_per_batch=1).withWatermark("ts", "1 hour")
    got = {r["start"]: r["n"] for r in st.drain(st.windowed_counts(stream, "1 hour"), "late").collect()}
    assert got[t0] == 1  # the record that came an hour late is not counted


def test_batches_are_written_once(spark, tmp_path):
    spark.range(10).coalesce(1).write.parquet(str(tmp_path / "in"))
    seen = []
    st.drain_batches(rd.stream_parquet(spark, str(tmp_path / "in"), spark.read.parquet(str(tmp_path / "in")).schema), "batches", lambda df, i: seen.append((i, df.count())))
    assert seen == [(0, 10)]


def test_csv_keeps_corrupt_rows(spark, tmp_path):
    (tmp_path / "x.csv").write_text("a,b\n1,x\nbad,y\n")
    rows = rd.read_csv(spark, str(tmp_path / "x.csv"), "a int, b string", corrupt="raw").collect()
    assert [r["a"] for r in rows] == [1, None] and rows[1]["raw"] == "bad,y"


def test_knowledge_base_round_trip(spark, tmp_path):
    kb = KnowledgeBase({"size": 2}, {"c": (("x", "y"), (1.0,))}, {"h": [("x", "p")]})
    kb.save(spark, str(tmp_path / "kb"))
    back = KnowledgeBase.load(spark, str(tmp_path / "kb"))
    assert back == kb and back.apply(wl.TEACHERS).common[2].bound == 2


def test_deep_hierarchy():
    h = Hierarchy([("a1", "a"), ("a2", "a"), ("b1", "b"), ("a", "top"), ("b", "top")])
    assert h.leaves("top") == ["a1", "a2", "b1"] and h.ancestor("a1", {"top"}) == "top" and h.coarse() == ["a", "b"]
    with pytest.raises(ValueError):
        Hierarchy([("x", "p"), ("x", "q")])


def test_equal_and_pairwise_weights(spark):
    dfs = [(spark.createDataFrame([(1, v)], "k int, a string"), "k") for v in "xyz"]
    one = ej.entity_join_many(dfs, ["a"], "equal").collect()[0]["a"]
    two = ej.entity_join_many(dfs, ["a"], "pairwise").collect()[0]["a"]
    assert {a["v"]: round(a["p"], 6) for a in one["atoms"]} == {"x": 0.333333, "y": 0.333333, "z": 0.333333}
    assert {a["v"]: a["p"] for a in two["atoms"]} == {"x": 0.25, "y": 0.25, "z": 0.5}


def test_shipping_choice():
    assert ms.choose_shipping(1000, 10, 100, 10, 50, 50, 4, 1, 1).plan == "right_to_left"
    assert ms.choose_shipping(10**6, 100, 10**6, 100, 10, 10, 8, 0.001, 0.001).plan.startswith("keys_of")


def test_salted_join_equals_join(spark):
    a = spark.createDataFrame([(1, i) for i in range(50)] + [(2, 99)], "k int, x int")
    b = spark.createDataFrame([(1, "p"), (2, "q"), (3, "r")], "k int, y string")
    assert sorted(map(tuple, rl.salted_join(a, b, ["k"], 4).select("k", "x", "y").collect())) == sorted(map(tuple, a.join(b, "k").select("k", "x", "y").collect()))


def test_asof_without_earlier_row(spark):
    a = spark.createDataFrame([("u", 1, 5), ("u", 2, 1)], "k string, id int, t int")
    b = spark.createDataFrame([("u", 3, "x"), ("u", 5, "y")], "k string, rt int, v string")
    assert sorted((r["id"], r["v"]) for r in rl.asof_join(a, b, ["k"], "t", "rt", ["v"]).collect()) == [(1, "y"), (2, None)]


def test_left_outer_keeps_unmatched(spark):
    a, b = wl.fixture(spark, "club")
    m = ej.match(a, b, wl.CLUB, how="left").where(F.col("r_key").isNull())
    assert sorted(r["l_key"] for r in m.collect()) == [2, 41, 53]


def test_builder(spark):
    from mergewise.plans.builder import EntityQuery

    a, b = wl.fixture(spark, "teachers")
    q = EntityQuery(KnowledgeBase({"age": 2})).join(a, b, wl.TEACHERS).where(*wl.TEACHERS_QUERY).localize()
    assert {(r["l_key"], r["r_key"]): r["poss"] for r in q.guard(100).run().collect()} == {(7004, 101): 0.25, (7004, 105): 0.75}
    assert {r["site"]: r["row_count"] for r in q.shipped().collect()} == {"left": 3, "right": 3}
    assert q.explain().splitlines()[0].startswith("dominant") and "[age <= 30]" in q.explain()
    with pytest.raises(ValueError):
        q.guard(1)


def test_entities_are_whole_or_refused(spark):
    spark.sparkContext.setCheckpointDir(spark.conf.get("spark.checkpoint.dir"))
    chain = spark.createDataFrame([(i, i + 1) for i in range(40)], "a long, b long")
    assert {r["entity"] for r in ej.resolve_entities(chain, "a", "b").collect()} == {0}
    with pytest.raises(RuntimeError, match="2 rounds"):
        ej.resolve_entities(chain, "a", "b", rounds=2)
