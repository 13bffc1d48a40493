"""Random instances against an exact-fraction model, and the engine's invariants."""

import random
from fractions import Fraction as Fr

import pytest

from mergewise.operators import baselines as bl
from mergewise.operators import entity_join as ej
from mergewise.operators import measures as ms
from mergewise.operators import neighborhood_join as nj
from mergewise.plans.predicates import Domain, Pred, by_attribute
from mergewise.plans.rewrite import localize
from mergewise.plans.spec import Common, Hierarchy, JoinSpec, Related

H = Hierarchy([("u1", "u"), ("u2", "u"), ("v1", "v"), ("v2", "v"), ("v3", "v")])
DOM = Domain(tuple(range(8)))


def instance(seed: int, nulls: float, single_parent: bool):
    r = random.Random(seed)
    maybe = lambda v: None if r.random() < nulls else v
    leaves = ["u1", "u2"] if single_parent else H.leaf_list
    left = [(i, r.choice("ab"), maybe(r.randrange(8)), maybe(r.choice("uv"))) for i in range(12)]
    right = [(100 + i, r.choice("ab"), maybe(r.randrange(8)), maybe(r.choice(leaves)), r.randrange(4)) for i in range(12)]
    preds = [Pred("name", "in", ("a",)), Pred("age", r.choice(["=", "<=", ">=", "<", ">"]), r.randrange(8)), Pred("priv", "<=", 2)]
    preds.append(r.choice([Pred("fine", "in", ("u1", "v2")), Pred("coarse", "=", "u")]))
    on = nulls > 0
    spec = JoinSpec(
        "k1", "k2", None, (Common("name", "name", "name", 0), Common("age", "age", "age", 2, domain=DOM, nullable=on)),
        (Related("coarse", "fine", "coarse", "fine", H, tuple(leaves) if single_parent else None, nullable=on),), right_private=("priv",),
    )
    return left, right, preds, spec


def exact(left, right, preds, spec):
    """The definition with fractions: every pair, full distributions."""
    leaves = H.leaf_list
    uniform = lambda vs: {v: Fr(1, len(vs)) for v in vs}
    mix = lambda a, b: {v: (a.get(v, Fr(0)) + b.get(v, Fr(0))) / 2 for v in {*a, *b}}
    out = {}
    for k1, n1, a1, c1 in left:
        for k2, n2, a2, f2, priv in right:
            if n1 != n2 or (a1 is not None and a2 is not None and abs(a1 - a2) > 2) or (c1 is not None and f2 is not None and H.parent[f2] != c1):
                continue
            ages = mix(*(uniform(DOM.values) if a is None else {a: Fr(1)} for a in (a1, a2)))
            coarse_of_fine = uniform(leaves) if f2 is None else {f2: Fr(1)}
            up: dict = {}
            for v, p in coarse_of_fine.items():
                up[H.parent[v]] = up.get(H.parent[v], Fr(0)) + p
            coarse = mix(uniform(["u", "v"]) if c1 is None else {c1: Fr(1)}, up)
            fine = mix(coarse_of_fine, uniform(leaves) if c1 is None else uniform(H.leaves(c1)))
            dist = {"name": {n1: Fr(1)}, "age": ages, "coarse": coarse, "fine": fine, "priv": {priv: Fr(1)}}
            poss = Fr(1)
            for attr, ps in by_attribute(preds).items():
                poss *= sum(p for v, p in dist[attr].items() if all(q.holds(v) for q in ps))
            if poss:
                out[(k1, k2)] = float(poss)
    return out


@pytest.mark.parametrize("seed,nulls,single", [(1, 0, True), (2, 0, False), (3, 0.25, True), (4, 0.25, False), (5, 0.5, False), (6, 0, False), (7, 0.1, False)])
def test_localized_equals_definition(spark, seed, nulls, single):
    left, right, preds, spec = instance(seed, nulls, single)
    a = spark.createDataFrame(left, "k1 int, name string, age int, coarse string")
    b = spark.createDataFrame(right, "k2 int, name string, age int, fine string, priv int")
    want = exact(left, right, preds, spec)
    for out in (ej.query(a, b, spec, preds)[0], bl.centralized(a, b, spec, preds), bl.brute_force(a, b, spec, preds)):
        rows = [(r["l_key"], r["r_key"], r["poss"]) for r in out.collect()]
        assert len(rows) == len({x[:2] for x in rows})
        assert {x[:2]: pytest.approx(x[2]) for x in rows} == want


def test_alpha_is_monotone_and_possibilities_are_bounded(spark):
    left, right, _, spec = instance(11, 0.25, False)
    a = spark.createDataFrame(left, "k1 int, name string, age int, coarse string")
    b = spark.createDataFrame(right, "k2 int, name string, age int, fine string, priv int")
    last = None
    for alpha in (0.05, 0.2, 0.5, 1.0):
        now = {(r["l_key"], r["r_key"]) for r in ej.match(a, b, spec, alpha).collect()}
        assert last is None or now <= last
        last = now
    assert all(0 < r["p_same"] <= 1 for r in ej.match(a, b, spec).collect())


def test_shipping_never_grows_with_rules(spark):
    left, right, preds, spec = instance(12, 0, True)
    a = spark.createDataFrame(left, "k1 int, name string, age int, coarse string")
    b = spark.createDataFrame(right, "k2 int, name string, age int, fine string, priv int")
    counts = [ms.shipped_by(a, b, spec, plan) for _, plan in bl.ablation(spec, preds)]
    assert all(x[0] >= y[0] and x[1] >= y[1] for x, y in zip(counts, counts[1:]))


def test_relaxed_predicate_is_implied():
    for seed in range(30):
        _, _, preds, spec = instance(seed, 0, True)
        plan = localize(preds, spec)
        assert all(not f.text.startswith("always") for f in plan.left)


@pytest.mark.parametrize("alpha", [0.5, 0.8, 0.9, 1.0])
def test_band_join_equals_all_pairs(spark, alpha):
    r = random.Random(3)
    xs, ys = [(i, round(r.uniform(-50, 50), 1)) for i in range(60)], [(i, round(r.uniform(-50, 50), 1)) for i in range(60)]
    got = {(q["a"], q["b"]) for q in nj.neighborhood_join(spark.createDataFrame(xs, "a int, x double"), spark.createDataFrame(ys, "b int, y double"), "x", "y", nj.Numeric(100.0), alpha).collect()}
    assert got == {(a, b) for a, x in xs for b, y in ys if (x == y if alpha == 1 else abs(x - y) <= (1 - alpha) * 100 + 1e-9)}


def test_no_nested_loops_in_blocked_plans(spark, small):
    from mergewise.sources import workloads as wl

    for out in (ej.match(*wl.parts(spark, small)), ej.match(*wl.parts(spark, small, nulls=True)), ej.match(*wl.suppliers_customers(spark, small, dominant=False)), ej.match(*wl.customers(spark, small))):
        plan = out._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" not in plan and "NestedLoop" not in plan
    with pytest.raises(ValueError):
        c = spark.range(3).selectExpr("id as k", "id as v")
        ej.match(c, c, JoinSpec("k", "k", None, (Common("v", "v", "v"),)))


def test_filters_reach_the_scan(spark, small):
    from mergewise.sources import workloads as wl

    a, b, spec = wl.parts(spark, small, ring=True)
    spark.conf.set("spark.sql.maxMetadataStringLength", "2000")
    plan = ej.query(a, b, spec, wl.PARTS_QUERY)[0]._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in plan and "LessThanOrEqual(p_size,32)" in plan and "LessThanOrEqual(p_retailprice,975.0)" in plan
