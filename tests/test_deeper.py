"""Tuples without partners, hierarchies of any depth, lookups by join, salts, guards, key and distance tables, each against plain Python."""

import random

import pytest

from mergewise.operators import baselines as bl
from mergewise.operators import entity_join as ej
from mergewise.operators import measures as ms
from mergewise.operators import neighborhood_join as nj
from mergewise.plans import spec as sp
from mergewise.plans.builder import EntityQuery
from mergewise.plans.predicates import Domain, Pairs, Path, Pred
from mergewise.plans.spec import Common, Hierarchy, JoinSpec, KeyTable, KnowledgeBase, Related

#: Three levels; b is a leaf beside inner nodes.
TREE = Hierarchy([("x", "root"), ("y", "root"), ("x1", "x"), ("x2", "x"), ("y1", "y"), ("y2", "y"), ("y3", "y"), ("b", "root")])


def sides(seed, nulls=0.0):
    r = random.Random(seed)
    maybe = lambda v: None if r.random() < nulls else v
    left = [(i, r.choice("ab"), maybe(r.randrange(10)), r.choice(["root", "x", "y"])) for i in range(14)]
    right = [(100 + i, r.choice("ab"), maybe(r.randrange(10)), r.choice(TREE.leaf_list)) for i in range(14)]
    spec = JoinSpec("k1", "k2", None, (Common("name", "name", "name", 0), Common("age", "age", "age", 1, domain=Domain(tuple(range(10))), nullable=nulls > 0)), (Related("coarse", "fine", "coarse", "fine", TREE),))
    return left, right, spec


def frames(spark, left, right):
    return spark.createDataFrame(left, "k1 int, name string, age int, coarse string"), spark.createDataFrame(right, "k2 int, name string, age int, fine string")


def pairs_of(left, right):
    return {(a[0], b[0]) for a in left for b in right if a[1] == b[1] and (a[2] is None or b[2] is None or abs(a[2] - b[2]) <= 1) and a[3] in TREE.path(b[3])}


@pytest.mark.parametrize("nulls", [0.0, 0.3])
@pytest.mark.parametrize("inline", [500, 1])
def test_outer_joins_and_deep_hierarchies(spark, monkeypatch, nulls, inline):
    monkeypatch.setattr(sp, "INLINE_NODES", inline)
    left, right, spec = sides(3, nulls)
    a, b = frames(spark, left, right)
    want = pairs_of(left, right)
    keys = lambda how, **kw: [(r["l_key"], r["r_key"]) for r in ej.match(a, b, spec, how=how, **kw).collect()]
    only_l, only_r = {(x[0], None) for x in left} - {(p, None) for p, _ in want}, {(None, y[0]) for y in right} - {(None, q) for _, q in want}
    assert want and (only_l or only_r)
    assert sorted(keys("inner")) == sorted(want) == sorted(keys("inner", salts=3))
    for how, more in (("left", only_l), ("right", only_r), ("full", only_l | only_r)):
        assert sorted(keys(how), key=str) == sorted(want | more, key=str)
    assert {r["l_key"] for r in ej.match(a, b, spec, how="left_semi").collect()} == {p for p, _ in want}
    assert {(r["l_key"], None) for r in ej.match(a, b, spec, how="left_anti").collect()} == only_l
    with pytest.raises(ValueError):
        ej.match(a, b, spec, how="left", plan=ej.localize((Pred("name", "=", "a"),), spec))


@pytest.mark.parametrize("inline", [500, 1])
def test_selection_over_a_deep_hierarchy(spark, monkeypatch, inline):
    monkeypatch.setattr(sp, "INLINE_NODES", inline)
    left, right, spec = sides(5)
    a, b = frames(spark, left, right)
    lv, rv = {x[0]: x for x in left}, {y[0]: y for y in right}
    for pred in (Pred("fine", "in", ("x1", "y2")), Pred("coarse", "in", ("x", "root"))):
        want = {}
        for p, q in pairs_of(left, right):
            c, f = lv[p][3], rv[q][3]
            under = TREE.leaves(c)
            poss = (pred.holds(f) + sum(map(pred.holds, under)) / len(under)) / 2 if pred.attr == "fine" else float(pred.holds(c))
            if poss:
                want[p, q] = pytest.approx(poss)
        for out in (ej.query(a, b, spec, (pred,))[0], bl.centralized(a, b, spec, (pred,)), bl.brute_force(a, b, spec, (pred,))):
            assert {(r["l_key"], r["r_key"]): r["poss"] for r in out.collect()} == want


def test_neighbourhoods_across_a_deep_hierarchy(spark):
    left = spark.createDataFrame([(1, "root"), (2, "x"), (3, "x1")], "k int, c string")
    right = spark.createDataFrame([(10, "x1"), (11, "y2"), (12, "b")], "j int, f string")
    want = {(1, 10): 1 / 6, (1, 11): 1 / 6, (1, 12): 1 / 6, (2, 10): 1 / 2}
    got = {(r["k"], r["j"]): r["sim"] for r in nj.neighborhood_join(left, right, "c", "f", nj.Hierarchical(TREE), 0.1).collect()}
    assert got == {k: pytest.approx((1 + m) / 2) for k, m in want.items()}
    swapped = nj.neighborhood_join(right, left, "f", "c", nj.Hierarchical(TREE, "coarse", coarse="right"), 1.0, salts=2)
    assert {(r["k"], r["j"]): r["sim"] for r in swapped.collect()} == dict.fromkeys(want, 1.0)


def test_key_tables_are_checked(spark):
    table = spark.createDataFrame([("a", 1), ("b", 2), ("c", 3)], "name string, id int")
    spec = JoinSpec("id", "name", KeyTable(table, "name", "id").check(), (Common("v", "v", "v"),))
    a, b = spark.createDataFrame([(1, 5), (2, 6), (4, 7)], "id int, v int"), spark.createDataFrame([("a", 5), ("b", 9), ("z", 1)], "name string, v int")
    got = {(r["key"], r["poss"]) for r in ej.query(a, b, spec, (Pred("v", "<", 9), Pred("id", "<", 3)))[0].collect()}
    assert got == {(1, 1.0), (2, 0.5)}
    for rows in ([("a", 1), ("a", 2)], [("a", 1), ("b", 1)]):
        with pytest.raises(ValueError):
            KeyTable(spark.createDataFrame(rows, "name string, id int"), "name", "id").check()


def test_distance_tables(spark):
    d = Pairs((("a", "b", 1.0), ("b", "c", 2.0)))
    assert d.near(1.0) == {"a": ["a", "b"], "b": ["a", "b"], "c": ["c"]} and d.distance("b", "a") == 1.0 and d.distance("a", "c") == float("inf")
    left, right = [(i, v) for i, v in enumerate("abcz")], [(10 + i, v) for i, v in enumerate("abcz")]
    spec = JoinSpec("k1", "k2", None, (Common("v", "v", "v", 1.0, d),))
    a, b = spark.createDataFrame(left, "k1 int, v string"), spark.createDataFrame(right, "k2 int, v string")
    assert {(r["l_v"], r["r_v"]) for r in ej.match(a, b, spec).collect()} == {("a", "a"), ("a", "b"), ("b", "a"), ("b", "b"), ("c", "c"), ("z", "z")}


def test_guard_and_salts_see_bands_and_unknown_values(spark):
    left, right, spec = sides(9, 0.3)
    a, b = frames(spark, left, right)
    l, r = ej.sites(a, b, spec)  # noqa: E741
    n = ms.estimated_pairs(l, r, spec)
    known = [sum(x[1] == y[1] and x[3] in TREE.path(y[3]) and (x[2] is None or y[2] is None or abs(x[2] // 1 - y[2] // 1) <= 1) for x in left for y in right)]
    assert known[0] <= n <= len(left) * len(right)
    band = JoinSpec("k1", "k2", None, (Common("age", "age", "age", 1),))
    left, right, _ = sides(9)
    a, b = frames(spark, left, right)
    with pytest.raises(ValueError):
        EntityQuery().join(a, b, band).guard(1)
    q = EntityQuery().join(a, b, band).guard(10_000).spread(5)
    assert q.salts > 1 and q.run().count() == sum(abs(x[2] - y[2]) <= 1 for x in left for y in right)


def test_knowledge_base_reaches_the_join(spark, tmp_path):
    kb = KnowledgeBase({"age": 1.0}, {"rank": (("low", "mid", "top"), (1.0, 5.0))}, {"coarse": [("l1", "n"), ("l2", "n"), ("l3", "m")]})
    kb.save(spark, str(tmp_path / "kb"))
    kb = KnowledgeBase.load(spark, str(tmp_path / "kb"))
    spec = kb.apply(JoinSpec("k", "j", None, (Common("age", "age", "age"), Common("rank", "rank", "rank", 1.0)), (Related("coarse", "fine", "coarse", "fine", TREE),)))
    assert spec.common[0].bound == 1.0 and spec.common[1].distance == Path(("low", "mid", "top"), (1.0, 5.0)) and spec.related[0].hierarchy.leaf_list == ["l1", "l2", "l3"]


def test_bloom_semijoin_loses_nothing(spark):
    a = spark.range(3000).selectExpr("id AS k1", "id % 1000 AS v")
    b = spark.range(300).selectExpr("id AS k2", "id * 7 AS v")
    spec = JoinSpec("k1", "k2", None, (Common("v", "v", "v", 0),))
    want = {i for i in range(3000) if (i % 1000) % 7 == 0}
    exact, bloom = ({r["l_key"] for r in bl.semijoin_reduce(a, b, spec, how=h)[0].collect()} for h in ("exact", "bloom"))
    assert exact == want and want <= bloom and len(bloom - want) <= 30


def test_naive_pushdown_takes_key_predicates(spark):
    left, right, spec = sides(4)
    a, b = frames(spark, left, right)
    got = {(r["l_key"], r["r_key"]) for r in bl.naive_pushdown(a, b, spec, (Pred("k1", "<", 5), Pred("name", "=", "a"))).collect()}
    assert got == {(p, q) for p, q in pairs_of(left, right) if p < 5 and dict((x[0], x[1]) for x in left)[p] == "a"}


def test_smaller_side_is_replicated(spark):
    big, small = spark.range(5000).selectExpr("id AS a", "id * 1.0 AS x"), spark.range(20).selectExpr("id AS b", "id * 10.0 AS y")
    for l, r, on in ((big, small, ("x", "y")), (small, big, ("y", "x"))):  # noqa: E741
        out = nj.band_join(l, r, *on, 2.0)
        assert {(q["a"], q["b"]) for q in out.collect()} == {(i, j) for i in range(5000) for j in range(20) if abs(i - 10 * j) <= 2}
    plan = nj.band_join(big, small, "x", "y", 2.0)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.index("Generate explode") > plan.index("Range (0, 5000")


def test_views_of_the_localized_relations_and_the_answers(spark):
    from mergewise.sources import workloads as wl

    a, b = wl.fixture(spark, "teachers")
    q = EntityQuery().join(a, b, wl.TEACHERS).where(*wl.TEACHERS_QUERY).localize()
    q.views("local_left", "local_right", "answers")
    assert [spark.sql(f"SELECT count(*) FROM {v}").first()[0] for v in ("local_left", "local_right", "answers")] == [3, 3, 2]
    assert spark.sql("SELECT round(max(poss), 2) FROM answers").first()[0] == 0.75
    plan = q.shipping()
    assert plan.cost > 0 and plan.plan in ("left_to_right", "right_to_left", "keys_of_left_then_right_rows", "keys_of_right_then_left_rows")
