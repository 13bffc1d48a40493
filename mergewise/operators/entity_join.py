"""Entity join: pairs records of one real-world entity from two sites, keeps disagreement as partial values, and selects by possibility.

Candidates come from equi-joins only: keys for compatible keys; otherwise dominant attributes, parents of related attributes and
bins of one bounded attribute (the smaller side is replicated into neighbouring bins, so each pair meets once; a cut on the possibility narrows
the bins). Attributes that may be unknown split the join into disjoint branches by the first unknown attribute; a branch blocks and filters on
the known ones. Blocks of few values are spread by a salt. Keys name tuples: each side's key is unique and not null.
"""

from __future__ import annotations

import itertools
from collections.abc import Callable, Iterable
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.column import Column

from mergewise.functions import partial_values as pv
from mergewise.plans.predicates import Pairs, Path, all_of, by_attribute
from mergewise.plans.rewrite import Localized, SiteFilter, localize
from mergewise.plans.spec import INLINE_NODES, Common, JoinSpec, Related, attach
from mergewise.sources.shared import stage

#: Bins are wider than the bound by this share, so that rounding never puts a pair on the bound two bins apart.
MAX_SPREAD = 1e-6


def left_side(df: DataFrame, spec: JoinSpec) -> DataFrame:
    names = [(spec.left_key, "l_key"), *((a.left, f"l_{a.name}") for a in spec.common), *((r.left, f"l_{r.coarse}") for r in spec.related), *((c, c) for c in spec.left_private)]
    return df.select(*(F.col(a).alias(b) for a, b in names))


def right_side(df: DataFrame, spec: JoinSpec) -> DataFrame:
    names = [(spec.right_key, "r_key"), *((a.right, f"r_{a.name}") for a in spec.common), *((r.right, f"r_{r.fine}") for r in spec.related), *((c, c) for c in spec.right_private)]
    return df.select(*(F.col(a).alias(b) for a, b in names))


def _columns(a) -> tuple[str, str]:
    return (f"l_{a.name}", f"r_{a.name}") if isinstance(a, Common) else (f"l_{a.coarse}", f"r_{a.fine}")


def _tag(a) -> str:
    return a.name if isinstance(a, Common) else a.coarse


def branches(spec: JoinSpec) -> Iterable[tuple[Column | None, Column | None, set[str]]]:
    """(left condition, right condition, attributes known on both sides): disjoint, together complete."""
    shared = spec.shared()
    may = [a for a in shared if a.nullable]
    sure = {_tag(a) for a in shared} - {_tag(a) for a in may}
    both = lambda xs, i: reduce(lambda p, q: p & q, [F.col(_columns(a)[i]).isNotNull() for a in xs]) if xs else None
    join = lambda p, q: q if p is None else p & q
    yield both(may, 0), both(may, 1), sure | {_tag(a) for a in may}
    for j, a in enumerate(may):
        known = sure | {_tag(x) for x in may[:j]}
        l, r = both(may[:j], 0), both(may[:j], 1)  # noqa: E741
        yield join(l, F.col(_columns(a)[0]).isNull()), r, known
        yield join(l, F.col(_columns(a)[0]).isNotNull()), join(r, F.col(_columns(a)[1]).isNull()), known


def agreement(a, kernel: str) -> Column:
    """Degree in [0, 1] to which one shared attribute lets a pair be one entity; 0 exactly if a rule separates them."""
    l, r = map(F.col, _columns(a))  # noqa: E741
    if isinstance(a, Related):
        total = float(len(a.hierarchy.leaf_list))
        fits = F.when(F.array_contains(F.col(f"_path_{a.coarse}"), l), F.lit(1.0) / F.col(f"_leaves_{a.coarse}")).otherwise(0.0)
        return F.when(l.isNull() | r.isNull(), F.lit(1.0 / total)).otherwise(fits) if a.nullable else F.coalesce(fits, F.lit(0.0))
    if a.bound is None:
        return F.lit(1.0)
    dist = a.dd(l, r) if a.distance != "abs" or not a.dominant else None
    inside = (l == r) if dist is None else dist <= a.bound
    degree = F.lit(1.0) if kernel == "gate" or not a.longest else F.lit(1.0) - dist / F.lit(a.longest + 1e-9) if dist is not None else F.lit(1.0)
    known = F.when(inside, degree).otherwise(0.0)
    if not a.nullable:
        return F.coalesce(known, F.lit(0.0))
    values = a.domain.values
    domain = F.array(*(F.lit(v) for v in values))
    near = lambda c: F.size(F.filter(domain, lambda v: (v == c) if dist is None else a.dd(v, c) <= a.bound)) / F.lit(float(len(values)))
    if isinstance(a.distance, (Path, Pairs)):
        close = sum(a.distance.distance(x, y) <= a.bound for x in values for y in values)
    else:
        close = sum((x == y) if a.dominant else abs(x - y) <= a.bound for x in values for y in values)
    return F.when(l.isNull() & r.isNull(), F.lit(close / len(values) ** 2)).when(l.isNull(), near(r)).when(r.isNull(), near(l)).otherwise(known)


def p_same(spec: JoinSpec, kernel: str = "gate") -> Column:
    """Possibility that a pair is one entity: product of the shared attributes' agreements. kernel: gate or similarity."""
    return reduce(lambda p, q: p * q, [agreement(a, kernel) for a in spec.shared()], F.lit(1.0))


def with_hierarchies(df: DataFrame, spec: JoinSpec) -> DataFrame:
    """df (a side, or pairs) with what its related values have in their hierarchies: _path_ (fine: nodes from the root), _leaves_ and _depth_ (coarse)."""
    for a in spec.related:
        h = a.hierarchy
        if f"r_{a.fine}" in df.columns:
            df = attach(df, f"r_{a.fine}", h.paths(), "array<string>", f"_path_{a.coarse}")
        if f"l_{a.coarse}" in df.columns:
            df = attach(df, f"l_{a.coarse}", h.leaf_counts(), "int", f"_leaves_{a.coarse}")
            df = attach(df, f"l_{a.coarse}", h.depths(), "int", f"_depth_{a.coarse}")
    return df


def _without(df: DataFrame, spec: JoinSpec, *more: str) -> DataFrame:
    return df.drop(*more, *(f"_{x}_{a.coarse}" for a in spec.related for x in ("path", "leaves", "depth")))


def generalized(a: Related) -> Column:
    """The fine value's ancestor at the level of the coarse value; its parent where that is unknown."""
    path = F.col(f"_path_{a.coarse}")
    return F.try_element_at(path, F.coalesce(F.col(f"_depth_{a.coarse}"), F.size(path) - 1, F.lit(1)))


def plan_bytes(df: DataFrame) -> int:
    """The optimiser's estimate of the size of df."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def _reach(a: Common, alpha: float | None, kernel: str) -> float:
    """Largest distance of a pair that can pass: the bound, or less where the cut needs more similarity."""
    if alpha is None or kernel == "gate" or not a.longest:
        return a.bound
    return min(a.bound, (1 - alpha) * (a.longest + 1e-9) + 1e-9)


def _blocked(l: DataFrame, r: DataFrame, spec: JoinSpec, known: set[str], allow_theta: bool, alpha: float | None = None, kernel: str = "gate", salts: int = 1, tasks: int = 0) -> DataFrame:  # noqa: E741
    keys, band = [], None
    for a in spec.shared():
        if _tag(a) not in known:
            continue
        lc, rc = _columns(a)
        if isinstance(a, Related):
            above = a.above()
            if a.flat():
                r = attach(r, rc, {k: ns[0] for k, ns in above.items() if ns}, "string", f"_p_{a.coarse}")
            else:
                r = attach(r, rc, above, "array<string>", "_all").withColumn(f"_p_{a.coarse}", F.explode("_all")).drop("_all")
            keys.append((lc, f"_p_{a.coarse}"))
        elif a.dominant and a.distance == "abs":
            keys.append((lc, rc))
        elif isinstance(a.distance, Pairs) and a.bound is not None:
            near = attach(r, rc, a.distance.near(a.bound), "array<string>", "_all")
            r = near.withColumn(f"_near_{a.name}", F.explode(F.coalesce("_all", F.array(rc)))).drop("_all")
            keys.append((lc, f"_near_{a.name}"))
        elif band is None and a.bound is not None and (a.distance == "abs" or isinstance(a.distance, Path)):
            band = a
    if band is not None:
        lc, rc = _columns(band)
        width = _reach(band, alpha, kernel) * (1 + MAX_SPREAD) + 1e-9
        place = lambda c: F.floor((_position(band, F.col(c)) if isinstance(band.distance, Path) else F.col(c)) / width)
        three = lambda c: F.explode(F.array(*(place(c) + d for d in (-1, 0, 1))))
        small_left = plan_bytes(l) < plan_bytes(r)
        l = l.withColumn("_bin", three(lc) if small_left else place(lc))  # noqa: E741
        r = r.withColumn("_rbin", place(rc) if small_left else three(rc))
        keys.append(("_bin", "_rbin"))
    if salts > 1 and keys:
        l = l.withColumn("_salt", F.pmod(F.xxhash64("l_key"), F.lit(salts)))  # noqa: E741
        r = r.withColumn("_rsalt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
        keys.append(("_salt", "_rsalt"))
    if not keys and not allow_theta:
        raise ValueError("no attribute to block on; a join of all pairs needs allow_theta=True")
    if tasks and keys:
        l, r = l.repartition(tasks, *(x for x, _ in keys)), r.repartition(tasks, *(y for _, y in keys)).hint("merge")  # noqa: E741
    joined = l.join(r, reduce(lambda p, q: p & q, (F.col(x) == F.col(y) for x, y in keys)), "inner") if keys else l.crossJoin(r)
    return joined.drop("_bin", "_rbin", "_salt", "_rsalt", *(f"_near_{a.name}" for a in spec.common), *(f"_p_{a.coarse}" for a in spec.related))


def _position(a: Common, c: Column) -> Column:
    return F.try_element_at(F.create_map(*(F.lit(x) for kv in a.distance.positions.items() for x in kv)), c)


def _apply(df: DataFrame, filters: list[SiteFilter], names: dict[str, str], known: set[str], private_nullable: bool) -> DataFrame:
    for f in filters:
        c = F.col(names[f.column])
        if f.attr is None:
            df = df.where(f.test(c) | c.isNull() if private_nullable else f.test(c))
        elif f.attr in known:
            df = df.where(f.test(c))
    return df


def sites(left: DataFrame, right: DataFrame, spec: JoinSpec, plan: Localized | None = None, known: set[str] | None = None) -> tuple[DataFrame, DataFrame]:
    """Both sites' relations after local processing: what would be shipped (of the all-known branch by default)."""
    l, r = left_side(left, spec), right_side(right, spec)  # noqa: E741
    if plan is None:
        return l, r
    if plan.empty:
        return l.where(F.lit(False)), r.where(F.lit(False))
    known = {_tag(a) for a in spec.shared()} if known is None else known
    lnames = {spec.left_key: "l_key", **{a.left: f"l_{a.name}" for a in spec.common}, **{x.left: f"l_{x.coarse}" for x in spec.related}, **{c: c for c in spec.left_private}}
    rnames = {spec.right_key: "r_key", **{a.right: f"r_{a.name}" for a in spec.common}, **{x.right: f"r_{x.fine}" for x in spec.related}, **{c: c for c in spec.right_private}}
    return _apply(l, plan.left, lnames, known, spec.private_nullable), _apply(r, plan.right, rnames, known, spec.private_nullable)


def match(left: DataFrame, right: DataFrame, spec: JoinSpec, alpha: float | None = None, kernel: str = "gate", plan: Localized | None = None, how: str = "inner", allow_theta: bool = False, salts: int = 1, tasks: int = 0) -> DataFrame:
    """Matched pairs with both sides' scalar values (l_*, r_*), private columns and p_same.

    how: inner, left, right, full, left_semi or left_anti; tuples without a partner have null on the other side (and, for incompatible keys, no p_same).
    salts: tasks that share a block of incompatible keys, whose right rows are repeated for each. tasks: among so many the blocks are dealt, however small
    the sites are (0: Spark decides, which merges small inputs into few tasks).
    """
    spec.validate(left, right)
    if plan is not None and how != "inner":
        raise ValueError("filters below an outer, semi or anti join would change which tuples have partners")
    if spec.compatible:
        l, r = sites(left, right, spec, plan)  # noqa: E741
        r = spec.with_left_key(r, "r_key", "_k")
        out = l.join(r, F.col("l_key") == F.col("_k"), how)
        if how in ("left_semi", "left_anti"):
            return out
        return out.withColumn("key", F.coalesce("l_key", "_k")).drop("_k").withColumn("p_same", F.lit(1.0))
    score = p_same(spec, kernel)
    keep = F.col("p_same") > 0 if alpha is None else F.col("p_same") >= alpha - 1e-12
    out = None
    for lcond, rcond, known in branches(spec):
        l, r = sites(left, right, spec, plan, known)  # noqa: E741
        l = l if lcond is None else l.where(lcond)  # noqa: E741
        r = r if rcond is None else r.where(rcond)
        l, r = with_hierarchies(l, spec), with_hierarchies(r, spec)  # noqa: E741
        part = _without(_blocked(l, r, spec, known, allow_theta, alpha, kernel, salts, tasks).withColumn("p_same", score).where(keep), spec)
        out = part if out is None else out.unionByName(part)
    return out if how == "inner" else _with_unmatched(out, *sites(left, right, spec), how)


def _with_unmatched(pairs: DataFrame, l: DataFrame, r: DataFrame, how: str) -> DataFrame:  # noqa: E741
    """pairs and the tuples of either side that no pair names, by key; or the left tuples with, or without, a pair."""
    named = lambda k: pairs.select(F.col(k).alias("_named")).distinct()
    if how in ("left_semi", "left_anti"):
        return l.join(named("l_key"), F.col("l_key") == F.col("_named"), how)
    out = pairs
    if how in ("left", "full"):
        out = out.unionByName(l.join(named("l_key"), F.col("l_key") == F.col("_named"), "left_anti"), allowMissingColumns=True)
    if how in ("right", "full"):
        out = out.unionByName(r.join(named("r_key"), F.col("r_key") == F.col("_named"), "left_anti"), allowMissingColumns=True)
    if out is pairs:
        raise ValueError(f"unknown join {how}")
    return out


def _sat(preds, c: Column, share: float | None) -> Column:
    hit = all_of(preds, c).cast("double")
    return F.coalesce(hit, F.lit(0.0)) if share is None else F.when(c.isNull(), F.lit(float(share))).otherwise(hit)


def attribute_possibility(name: str, preds, spec: JoinSpec) -> Column:
    """Probability that the integrated attribute satisfies all its predicates, straight from the two scalars (and the columns of _judged)."""
    a = spec.attribute(name)
    if isinstance(a, Common):
        share = a.domain.share(preds) if a.nullable else None
        return (_sat(preds, F.col(f"l_{a.name}"), share) + _sat(preds, F.col(f"r_{a.name}"), share)) / 2
    if isinstance(a, Related):
        h, l, r = a.hierarchy, F.col(f"l_{a.coarse}"), F.col(f"r_{a.fine}")  # noqa: E741
        holds = lambda v: all(p.holds(v) for p in preds)
        if name == a.coarse:
            coarse, leaves = list(a.coarse_domain or h.coarse()), h.leaf_list
            up = F.coalesce(all_of(preds, generalized(a)).cast("double"), F.lit(0.0))
            if a.nullable:
                up = F.when(r.isNull(), F.lit(sum(holds(h.parent[v]) for v in leaves) / len(leaves))).otherwise(up)
            return (_sat(preds, l, sum(map(holds, coarse)) / len(coarse) if a.nullable else None) + up) / 2
        under = F.coalesce(F.col(f"_share_{a.fine}"), F.lit(0.0))
        share = sum(map(holds, h.leaf_list)) / len(h.leaf_list)
        if a.nullable:
            under = F.when(l.isNull(), F.lit(share)).otherwise(under)
        return (_sat(preds, r, share if a.nullable else None) + under) / 2
    if name in (spec.left_key, spec.right_key):
        return _sat(preds, F.col("l_key" if name == spec.left_key else "r_key"), None)
    domain = spec.private_domains.get(name)
    return _sat(preds, F.col(name), domain.share(preds) if domain and spec.private_nullable else None)


def _judged(matched: DataFrame, groups: dict, spec: JoinSpec) -> tuple[DataFrame, list[str]]:
    """matched with the hierarchy columns that possibilities of related attributes need, and the names of those columns."""
    before = set(matched.columns)
    if any(isinstance(spec.attribute(n), Related) for n in groups):
        matched = with_hierarchies(matched, spec)
    for name, preds in groups.items():
        a = spec.attribute(name)
        if isinstance(a, Related) and name == a.fine:
            matched = attach(matched, f"l_{a.coarse}", a.hierarchy.shares(lambda v, ps=preds: all(p.holds(v) for p in ps)), "double", f"_share_{a.fine}")
    return matched, [c for c in matched.columns if c not in before]


def possible_select(matched: DataFrame, preds, spec: JoinSpec, min_poss: float | None = None) -> DataFrame:
    """matched with poss, the probability of the conjunction (attributes independent), where it is positive or at least min_poss."""
    groups = by_attribute(preds)
    matched, extra = _judged(matched, groups, spec)
    poss = reduce(lambda p, q: p * q, [attribute_possibility(n, ps, spec) for n, ps in groups.items()], F.lit(1.0))
    out = matched.withColumn("poss", poss)
    return out.where(F.col("poss") > 0 if min_poss is None else F.col("poss") >= min_poss - 1e-12).drop(*extra)


def any_of(matched: DataFrame, preds, spec: JoinSpec) -> DataFrame:
    """Disjunction across attributes: one minus the product of the attributes' failures."""
    groups = by_attribute(preds)
    matched, extra = _judged(matched, groups, spec)
    fail = reduce(lambda p, q: p * q, [F.lit(1.0) - attribute_possibility(n, ps, spec) for n, ps in groups.items()])
    return matched.withColumn("poss", F.lit(1.0) - fail).where(F.col("poss") > 1e-12).drop(*extra)


def certain(selected: DataFrame) -> DataFrame:
    return selected.where(F.col("poss") >= 1 - 1e-12)


def top_k(selected: DataFrame, k: int, keys: list[str], score: str = "poss") -> DataFrame:
    """k best by poss, or by poss times p_same; ties by key."""
    by = F.col("poss") if score == "poss" else F.col("poss") * F.col("p_same")
    return selected.orderBy(by.desc(), *keys).limit(k)


def integrate(matched: DataFrame, spec: JoinSpec) -> DataFrame:
    """Partial values of the shared attributes in place of the two sides' scalars."""
    out = matched
    for a in spec.common:
        out = out.withColumn(a.name, pv.pv_combine_scalars(F.col(f"l_{a.name}"), F.col(f"r_{a.name}")))
    if spec.related:
        out = with_hierarchies(out, spec)
    for a in spec.related:
        l, r, h = F.col(f"l_{a.coarse}"), F.col(f"r_{a.fine}"), a.hierarchy  # noqa: E741
        out = attach(out, f"l_{a.coarse}", {n: h.leaves(n) for n in h.children}, "array<string>", "_under")
        fine = pv.pv_uniform(F.coalesce("_under", F.array().cast("array<string>")))
        out = out.withColumn(a.coarse, pv.pv_combine_scalars(l, generalized(a))).withColumn(a.fine, pv.pv_combine(pv.pv_of(r), fine)).drop("_under")
    out = _without(out, spec)
    drop = [c for a in spec.shared() for c in _columns(a)]
    return out.drop(*drop)


def entity_join(left: DataFrame, right: DataFrame, spec: JoinSpec, alpha: float | None = None, kernel: str = "gate", how: str = "inner") -> DataFrame:
    """The integrated relation. Compatible keys: one row for each key in both; incompatible: one for each pair that may be one entity."""
    return integrate(match(left, right, spec, alpha, kernel, how=how), spec)


def tasks_for(spark) -> int:
    """Tasks for a join whose output is much larger than its input: dealt by number, as Spark would merge the small inputs into a few."""
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism)


def entity_candidates(left: DataFrame, right: DataFrame, spec: JoinSpec, fine: str, shown: Callable[[Column], Column] = lambda p: p) -> DataFrame:
    """One row for each pair and candidate of a related fine attribute, (l_key, r_key, v, p): the exploded entity join. shown: p as it is returned.

    Candidates and what shown makes of p are worked out once for each pair of a coarse and a fine value; pairs of rows look their list up and are repeated last.
    """
    a = spec.attribute(fine)
    matched = match(left, right, spec, tasks=tasks_for(left.sparkSession)).select("l_key", "r_key", f"l_{a.coarse}", f"r_{a.fine}")
    if a.nullable:
        values = matched.select(f"l_{a.coarse}", f"r_{a.fine}").distinct()
    else:
        coarse = left.select(F.col(a.left).alias(f"l_{a.coarse}")).distinct()
        paths = attach(right.select(F.col(a.right).alias(f"r_{a.fine}")).distinct(), f"r_{a.fine}", a.hierarchy.paths(), "array<string>", "_path")
        values = coarse.join(paths.withColumn("_node", F.explode("_path")), F.col(f"l_{a.coarse}") == F.col("_node")).select(f"l_{a.coarse}", f"r_{a.fine}")
    alone = JoinSpec("_k", "_k", None, (), (a,))
    listed = pv.pv_explode(integrate(values.withColumn("_x", F.col(f"l_{a.coarse}")).withColumn("_y", F.col(f"r_{a.fine}")), alone), fine, ["_x", "_y"])
    listed = listed.groupBy("_x", "_y").agg(F.collect_list(F.struct("v", shown(F.col("p")).alias("p"))).alias("_c"))
    listed = F.broadcast(listed) if len(a.hierarchy.parent) <= INLINE_NODES else listed
    same = (lambda x, y: x.eqNullSafe(y)) if a.nullable else (lambda x, y: x == y)
    return matched.join(listed, same(F.col(f"l_{a.coarse}"), F.col("_x")) & same(F.col(f"r_{a.fine}"), F.col("_y"))).select("l_key", "r_key", F.inline("_c").alias("v", "p"))


def query(left: DataFrame, right: DataFrame, spec: JoinSpec, preds, alpha: float | None = None, kernel: str = "gate", rules=None) -> tuple[DataFrame, Localized]:
    """Localized selection over an entity join: (pairs with poss, the rewriting)."""
    plan = localize(preds, spec) if rules is None else localize(preds, spec, frozenset(rules))
    above = preds if any(a.nullable for a in spec.shared()) or spec.private_nullable else plan.residual
    return possible_select(match(left, right, spec, alpha, kernel, plan), above, spec), plan


def entity_join_many(relations: list[tuple[DataFrame, str]], attrs: list[str], weighting: str = "equal") -> DataFrame:
    """n relations with one key representation: (key, attribute partial values). relations: (df, key column), each with attrs.

    equal: every source weighs 1/n; pairwise: folding two at a time, so earlier sources weigh less (not associative).
    """
    n = len(relations)
    out = None
    for i, (df, key) in enumerate(relations):
        part = df.select(F.col(key).alias("key"), *(pv.pv_of(F.col(a)).alias(f"_{i}_{a}") for a in attrs))
        out = part if out is None else out.join(part, "key")
    for a in attrs:
        acc = F.col(f"_0_{a}")
        for i in range(1, n):
            acc = pv.pv_combine(acc, F.col(f"_{i}_{a}"), i / (i + 1) if weighting == "equal" else 0.5)
        out = out.withColumn(a, acc)
    return out.select("key", *attrs)


def entities(left: DataFrame, right: DataFrame, spec: JoinSpec, offset: int = 0) -> DataFrame:
    """match followed by resolve_entities, without its pairs: (id, entity) of every matched tuple. offset is added to right ids, so that both sides' ids differ.

    Tuples of one side with equal shared attributes have the same partners, so the least id of each such class stands for it.
    """
    def classes(side: DataFrame, key: str, attrs: list[str], shift: int):
        ids = side.withColumn("_id", F.col(key) + F.lit(shift)) if shift else side.withColumn("_id", F.col(key))
        return ids, ids.groupBy(*attrs).agg(F.min(key).alias(key), F.min("_id").alias("_rep"))

    sides = [(left, spec.left_key, [*(a.left for a in spec.common), *(r.left for r in spec.related)], 0), (right, spec.right_key, [*(a.right for a in spec.common), *(r.right for r in spec.related)], offset)]
    (lids, lc), (rids, rc) = (classes(*s) for s in sides)
    narrow = replace(spec, left_private=(), right_private=())
    pairs = match(lc.drop("_rep"), rc.drop("_rep"), narrow).select(F.col("l_key").alias("a"), (F.col("r_key") + F.lit(offset)).alias("b") if offset else F.col("r_key").alias("b"))
    labels = resolve_entities(pairs, "a", "b")
    out = None
    for (ids, reps), (_, _, attrs, _) in zip(((lids, lc), (rids, rc)), sides):
        named = reps.select(*(F.col(c).alias(f"_c{i}") for i, c in enumerate(attrs)), "_rep").join(labels.select(F.col("id").alias("_of"), "entity"), F.col("_rep") == F.col("_of"))
        part = ids.join(named, reduce(lambda p, q: p & q, [F.col(c).eqNullSafe(F.col(f"_c{i}")) for i, c in enumerate(attrs)])).select(F.col("_id").alias("id"), "entity")
        out = part if out is None else out.unionByName(part)
    return out


def resolve_entities(pairs: DataFrame, a: str, b: str, rounds: int | None = None) -> DataFrame:
    """Pairs clustered into entities: (id, entity), the least id reachable. Each round hooks every id to its least neighbour, halves the paths and joins hooked ids into one.

    Every round at least halves the ids that still have pairs; slim tables are staged each round. rounds: raises if pairs are left after these; no bound by default.
    """
    ends = pairs.select(F.col(a).alias("x"), F.col(b).alias("y")).where("x is not null and y is not null")
    edges = stage(ends.where("x <> y").select(F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y")).distinct(), "edges")
    labels = None
    for done in itertools.count(1):
        near = edges.select(F.col("y").alias("id"), F.col("x").alias("m")).unionByName(edges.select(F.col("x").alias("id"), F.col("x").alias("m")))
        up = stage(near.groupBy("id").agg(F.min("m").alias("entity")), "hooks")
        above = up.select(F.col("id").alias("of"), F.col("entity").alias("up"))
        up = stage(up.join(above, F.col("entity") == F.col("of")).select("id", F.col("up").alias("entity")), "hooks")
        above = up.select(F.col("id").alias("of"), F.col("entity").alias("up"))
        labels = up if labels is None else stage(labels.join(above, F.col("entity") == F.col("of"), "left").select("id", F.coalesce("up", "entity").alias("entity")), "labels")
        left = edges.join(above, F.col("x") == F.col("of")).select(F.col("up").alias("x"), "y")
        both = left.join(above, F.col("y") == F.col("of")).select("x", F.col("up").alias("y"))
        edges = stage(both.where("x <> y").select(F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y")).distinct(), "edges")
        if edges.isEmpty():
            return labels
        if done == rounds:
            raise RuntimeError(f"entities still change after {rounds} rounds")
