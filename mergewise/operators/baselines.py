"""Other ways to answer a selection over an entity join, for comparison: they ship more, or lose answers."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mergewise.operators import entity_join as ej
from mergewise.plans.predicates import by_attribute
from mergewise.plans.rewrite import ALL_RULES, Localized, SiteFilter, localize
from mergewise.plans.spec import Common, JoinSpec, Related, attach

#: Steps of the ablation: the rules that each adds to those before.
ABLATION = (("none", ()), ("private", ("private",)), ("dominant", ("dominant",)), ("relaxed", ("relaxed",)), ("hierarchy", ("hierarchy_fine", "hierarchy_empty", "hierarchy_coarse")))


def centralized(left: DataFrame, right: DataFrame, spec: JoinSpec, preds, alpha: float | None = None) -> DataFrame:
    """Ship both whole relations, join, then select."""
    return ej.possible_select(ej.match(left, right, spec, alpha), preds, spec)


def naive_pushdown(left: DataFrame, right: DataFrame, spec: JoinSpec, preds, alpha: float | None = None) -> DataFrame:
    """Every predicate evaluated unchanged at each site that has its attribute: loses tuples whose sources disagree."""
    return ej.possible_select(ej.match(left, right, spec, alpha, plan=naive_plan(spec, preds)), preds, spec)


def naive_plan(spec: JoinSpec, preds) -> Localized:
    plan = Localized(residual=list(preds))
    for p in preds:
        a = spec.attribute(p.attr)
        if isinstance(a, Common):
            plan.left.append(SiteFilter(a.left, a.name, p.column, str(p)))
            plan.right.append(SiteFilter(a.right, a.name, p.column, str(p)))
        elif isinstance(a, Related):
            side, column = (plan.left, a.left) if p.attr == a.coarse else (plan.right, a.right)
            side.append(SiteFilter(column, a.coarse, p.column, str(p)))
        elif p.attr == spec.left_key:
            plan.left.append(SiteFilter(spec.left_key, None, p.column, str(p)))
        else:
            (plan.left if p.attr in spec.left_private else plan.right).append(SiteFilter(p.attr, None, p.column, str(p)))
    return plan


def plain_join(left: DataFrame, right: DataFrame, spec: JoinSpec, preds=()) -> DataFrame:
    """Equality on the key (or on every shared attribute): entities whose sources disagree are missed, not merged."""
    l, r = ej.sites(left, right, spec)  # noqa: E741
    if spec.compatible:
        r = spec.with_left_key(r, "r_key", "_k")
    on = [F.col("l_key") == F.col("_k")] if spec.compatible else []
    on += [F.col(f"l_{a.name}") == F.col(f"r_{a.name}") for a in spec.common]
    out = l.join(r, reduce(lambda p, q: p & q, on)).drop("_k")
    for name, ps in by_attribute(preds).items():
        a = spec.attribute(name)
        c = F.col(f"l_{name}") if isinstance(a, Common) else F.col(name)
        for p in ps:
            out = out.where(p.column(c))
    return out


def strict_entity_join(left: DataFrame, right: DataFrame, spec: JoinSpec, alpha: float | None = None) -> DataFrame:
    """Entity matching without missing data or related attributes: rows with an unknown shared value are dropped, hierarchies ignored. Our reading of the earlier operator."""
    known = JoinSpec(spec.left_key, spec.right_key, spec.key_map, tuple(Common(a.name, a.left, a.right, a.bound, a.distance, a.domain, False, a.longest) for a in spec.common), (), spec.left_private, spec.right_private)
    return ej.match(left.dropna(subset=[a.left for a in spec.common]), right.dropna(subset=[a.right for a in spec.common]), known, alpha)


#: Longs of a Bloom filter, and its hash functions: fixed, whatever the number of keys.
BLOOM_WORDS, BLOOM_HASHES = 1 << 16, 2


def _bloom_semi(df: DataFrame, keys: DataFrame) -> DataFrame:
    """Rows of df (with a key struct _s) that pass a Bloom filter of keys: the filter is a table of at most BLOOM_WORDS longs, all that travels. Some others pass too."""
    for seed in range(BLOOM_HASHES):
        h = F.pmod(F.xxhash64(F.lit(seed), "_s"), F.lit(64 * BLOOM_WORDS))
        bit = F.call_function("shiftleft", F.lit(1).cast("long"), (F.col("_h") % 64).cast("int"))
        words = keys.withColumn("_h", h).groupBy(F.floor(F.col("_h") / 64).alias("_w")).agg(F.bit_or(bit).alias("_bits"))
        df = df.withColumn("_h", h).join(F.broadcast(words), (F.floor(F.col("_h") / 64) == F.col("_w")) & (F.col("_bits").bitwiseAND(bit) != 0), "left_semi").drop("_h")
    return df


def blocking_keys(l: DataFrame, r: DataFrame, spec: JoinSpec, bands: bool) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame] | None:  # noqa: E741
    """(left and right with their blocking values as a struct _s, and for each the values that a partner may have): dominant and related attributes, and with bands the bins of a bounded one."""
    if spec.compatible:
        r = spec.with_left_key(r, "r_key", "_k")
        l, r = l.withColumn("_s", F.struct(F.col("l_key").alias("k"))), r.withColumn("_s", F.struct(F.col("_k").alias("k"))).drop("_k")  # noqa: E741
        return l, r, l.select("_s").distinct(), r.select("_s").distinct()
    lk, rk, band = [], [], None
    for a in spec.shared():
        if isinstance(a, Common) and a.dominant and not a.nullable and a.distance == "abs":
            lk.append(F.col(f"l_{a.name}"))
            rk.append(F.col(f"r_{a.name}"))
        elif isinstance(a, Related) and not a.nullable and a.flat():
            r = attach(r, f"r_{a.fine}", {k: ns[0] for k, ns in a.above().items() if ns}, "string", f"_p_{a.coarse}")
            lk.append(F.col(f"l_{a.coarse}"))
            rk.append(F.col(f"_p_{a.coarse}"))
        elif bands and isinstance(a, Common) and a.bound and not a.nullable and a.distance == "abs" and band is None:
            band = a
    if not lk and band is None:
        return None
    struct = lambda cs, extra: F.struct(*(c.alias(f"k{i}") for i, c in enumerate(cs)), *([extra.alias("bin")] if extra is not None else []))
    place = lambda c: F.floor(F.col(c) / (band.bound * (1 + ej.MAX_SPREAD) + 1e-9))
    made = []
    for df, cs, side in ((l, lk, "l"), (r, rk, "r")):
        at = place(f"{side}_{band.name}") if band is not None else None
        around = df.withColumn("_bin", F.explode(F.array(*(at + d for d in (-1, 0, 1))))) if band is not None else df
        made.append((df.withColumn("_s", struct(cs, at)), around.select(struct(cs, F.col("_bin") if band is not None else None).alias("_s")).distinct()))
    (l, lkeys), (r, rkeys) = made  # noqa: E741
    return l, r.drop(*(f"_p_{a.coarse}" for a in spec.related)), lkeys, rkeys


def semijoin_reduce(left: DataFrame, right: DataFrame, spec: JoinSpec, plan: Localized | None = None, how: str = "exact", bands: bool = False) -> tuple[DataFrame, DataFrame]:
    """Each site keeps the rows whose blocking values a row of the other site can have: distinct values travel, not rows.

    bands: a bounded attribute takes part by bin. how: exact, or bloom (a filter of fixed size travels; a few rows without a partner stay).
    """
    l, r = ej.sites(left, right, spec, plan)  # noqa: E741
    keys = blocking_keys(l, r, spec, bands)
    if keys is None:
        return l, r
    lk, rk, ls, rs = keys
    semi = _bloom_semi if how == "bloom" else lambda df, ks: df.join(ks, "_s", "left_semi")
    return semi(lk, rs).drop("_s").select(*l.columns), semi(rk, ls).drop("_s").select(*r.columns)


def brute_force(left: DataFrame, right: DataFrame, spec: JoinSpec, preds=(), alpha: float | None = None) -> DataFrame:
    """Every pair scored by the rules: the definition, for small inputs."""
    l, r = ej.sites(left, right, spec)  # noqa: E741
    keep = F.col("p_same") > 0 if alpha is None else F.col("p_same") >= alpha - 1e-12
    pairs = ej.with_hierarchies(l, spec).crossJoin(ej.with_hierarchies(r, spec)).withColumn("p_same", ej.p_same(spec)).where(keep)
    return ej.possible_select(pairs.select(*l.columns, *r.columns, "p_same"), preds, spec)


def shipped_in_steps(left: DataFrame, right: DataFrame, spec: JoinSpec, preds) -> list[tuple[str, DataFrame, DataFrame]]:
    """(step, left, right): what each site ships as the groups of rules are added, and last after a semijoin that also uses bins."""
    steps = ablation(spec, preds)
    out = [(name, *ej.sites(left, right, spec, plan)) for name, plan in steps]
    return [*out, ("semijoin", *semijoin_reduce(left, right, spec, steps[-1][1], bands=True))]


def ablation(spec: JoinSpec, preds) -> list[tuple[str, Localized]]:
    """Localizations with one more group of rules at each step."""
    rules: set[str] = set()
    out = []
    for name, more in ABLATION:
        rules |= set(more)
        out.append((name, localize(preds, spec, frozenset(rules) & ALL_RULES)))
    return out
