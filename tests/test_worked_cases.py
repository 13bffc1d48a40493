"""The worked cases with known answers."""

import pytest
from pyspark.sql import functions as F

from mergewise.functions import partial_values as pv
from mergewise.operators import baselines as bl
from mergewise.operators import entity_join as ej
from mergewise.operators import neighborhood_join as nj
from mergewise.plans.predicates import Path, Pred
from mergewise.plans.rewrite import classify, localize, relax
from mergewise.plans.spec import Common
from mergewise.sources import workloads as wl


def as_dict(value):
    return {a["v"]: round(a["p"], 9) for a in value["atoms"]}


def test_club_join_keeps_conflicts(spark):
    rows = {r["key"]: r for r in ej.entity_join(*wl.fixture(spark, "club"), wl.CLUB).collect()}
    assert sorted(rows) == [30, 46, 55]
    assert as_dict(rows[30]["class"]) == {"junior": 0.5, "sophomore": 0.5}
    assert as_dict(rows[46]["class"]) == {"freshman": 1.0}
    assert as_dict(rows[55]["age"]) == {19: 0.5, 20: 0.5}
    assert rows[30]["dept"] == "CS" and rows[55]["phone"] == 6450


def test_club_selection_possibilities(spark):
    a, b = wl.fixture(spark, "club")
    got = {r["key"]: r["poss"] for r in ej.query(a, b, wl.CLUB, wl.CLUB_QUERY)[0].collect()}
    assert got == {30: 0.5, 55: 0.25}
    assert bl.naive_pushdown(a, b, wl.CLUB, wl.CLUB_QUERY).count() == 0  # unchanged predicates at both sites lose both answers


def test_compatible_keys_push_nothing_shared(spark):
    plan = localize(wl.CLUB_QUERY, wl.CLUB)
    assert not plan.left and not plan.right and len(plan.residual) == 2


def test_teachers_localization(spark):
    a, b = wl.fixture(spark, "teachers")
    plan = localize(wl.TEACHERS_QUERY, wl.TEACHERS)
    left, right = ej.sites(a, b, wl.TEACHERS, plan)
    assert sorted(r["l_key"] for r in left.collect()) == [7003, 7004, 7006]
    assert sorted(r["r_key"] for r in right.collect()) == [101, 105, 108]
    assert len(plan.residual) == 2 and {p.attr for p in plan.residual} == {"specialty", "age"}
    assert [t.split(":")[0] for t in plan.trace] == ["dominant", "hierarchy_coarse", "hierarchy_fine", "relaxed", "private"]
    classes = classify(wl.TEACHERS_QUERY, wl.TEACHERS)
    assert {k: len(v) for k, v in classes.items()} == {"private_left": 0, "private_right": 1, "common": 2, "related": 2, "key": 0}


def test_teachers_join_and_answers(spark):
    a, b = wl.fixture(spark, "teachers")
    pairs = ej.match(a, b, wl.TEACHERS)
    assert sorted((r["l_key"], r["r_key"]) for r in pairs.collect()) == [(7001, 104), (7001, 109), (7004, 101), (7004, 105)]
    for out in (ej.query(a, b, wl.TEACHERS, wl.TEACHERS_QUERY)[0], bl.centralized(a, b, wl.TEACHERS, wl.TEACHERS_QUERY)):
        assert {(r["l_key"], r["r_key"]): r["poss"] for r in out.collect()} == {(7004, 101): 0.25, (7004, 105): 0.75}


def test_fine_value_meets_coarse_value(spark):
    a, b = wl.fixture(spark, "teachers")
    j = ej.entity_join(a, b, wl.TEACHERS).where("l_key = 7004 and r_key = 101").collect()[0]
    assert as_dict(j["specialty"]) == {"CN": 0.625, "DB": 0.125, "IP": 0.125, "AI": 0.125}
    assert as_dict(j["department"]) == {"CS": 1.0}
    sel = ej.possible_select(ej.match(a, b, wl.TEACHERS).where("l_key = 7004 and r_key = 101"), [Pred("specialty", "=", "AI")], wl.TEACHERS).collect()
    assert sel[0]["poss"] == 0.125


def test_empty_by_hierarchy(spark):
    a, b = wl.fixture(spark, "teachers")
    out, plan = ej.query(a, b, wl.TEACHERS, [Pred("department", "=", "EE")])
    assert plan.empty and out.count() == 0
    assert "Exchange" not in out._jdf.queryExecution().executedPlan().toString()


def test_cities_by_definition(spark):
    a, b = wl.fixture(spark, "cities")
    got = {(r["s"], r["c"]): round(r["sim"], 2) for r in nj.neighborhood_join(a, b, "s_city", "c_city", nj.Ordered(wl.CITIES), 0.8).collect()}
    # the definition joins (s3, c3) too: both are in the same city
    assert got == {("s1", "c1"): 0.82, ("s1", "c2"): 1.0, ("s2", "c4"): 0.91, ("s3", "c3"): 1.0}


def test_hierarchy_similarity(spark):
    a = spark.createDataFrame([("t", "CS")], "t string, dept string")
    b = spark.createDataFrame([("c", "AI"), ("d", "CE")], "c string, spec string")
    fine = nj.neighborhood_join(a, b, "dept", "spec", nj.Hierarchical(wl.SPECIALTIES, "fine"), 0.5).collect()
    assert [(r["c"], r["sim"]) for r in fine] == [("c", 0.625)]
    coarse = nj.neighborhood_join(a, b, "dept", "spec", nj.Hierarchical(wl.SPECIALTIES, "coarse"), 1.0).collect()
    assert [(r["c"], r["sim"]) for r in coarse] == [("c", 1.0)]
    assert nj.neighborhood_join(a, b, "dept", "spec", nj.Hierarchical(wl.SPECIALTIES, "fine"), 0.7).count() == 0


@pytest.mark.parametrize(
    "pred,keeps",
    [
        (Pred("a", "=", 30), range(28, 33)), (Pred("a", ">=", 30), range(28, 60)), (Pred("a", "<=", 30), range(0, 33)), (Pred("a", ">", 30), range(29, 60)), (Pred("a", "<", 30), range(0, 32)),
        (Pred("a", "between", (10, 12)), range(8, 15)), (Pred("a", "in", (5, 50)), [*range(3, 8), *range(48, 53)]), (Pred("a", "<>", 30), range(0, 60)),
    ],
)
def test_relaxation(pred, keeps):
    r = relax(pred, Common("a", "a", "a", 2))
    assert [v for v in range(60) if r.holds(v)] == list(keeps)


def test_relaxation_nonnumeric_and_unbounded():
    r = relax(Pred("c", "=", "Hsinchu"), Common("c", "c", "c", 2, wl.CITIES))
    assert {v for v in wl.CITIES.values if r.holds(v)} == {"Taipei", "Hsinchu"}
    assert relax(Pred("d", "=", "MS"), Common("d", "d", "d")).op == "always"


def test_partial_value_algebra(spark):
    df = spark.createDataFrame([("a", "b"), ("a", "a"), ("a", None), (None, None)], "x string, y string")
    rows = df.select(pv.pv_combine(pv.pv_of(F.col("x")), pv.pv_of(F.col("y"))).alias("g"), pv.pv_combine_scalars(F.col("x"), F.col("y")).alias("s")).collect()
    for r in rows:
        assert as_dict(r["g"]) == as_dict(r["s"]) and r["g"]["rest"] == r["s"]["rest"]
    e = df.select(pv.pv_expand(pv.pv_combine_scalars(F.col("x"), F.col("y")), F.array(F.lit("a"), F.lit("b"))).alias("e"))
    assert [as_dict(r["e"]) for r in e.collect()] == [{"a": 0.5, "b": 0.5}, {"a": 1.0}, {"a": 0.75, "b": 0.25}, {"a": 0.5, "b": 0.5}]
    assert pv.invalid_pvs(e, "e").count() == 0


def test_path_positions():
    p = Path(("x", "y", "z"), (1.0, 3.0))
    assert p.longest == 4.0 and p.distance("x", "z") == 4.0 and p.distance("y", "z") == 3.0
