"""What a plan costs and how good its answers are: rows and bytes shipped, candidate pairs, equivalence, conflicts, precision and recall."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mergewise.operators import entity_join as ej
from mergewise.plans.spec import Common, JoinSpec

_WIDTH = {"int": 4, "bigint": 8, "double": 8, "float": 4, "smallint": 2, "tinyint": 1, "boolean": 1, "timestamp": 8, "timestamp_ntz": 8, "date": 4}


def row_bytes(df: DataFrame):
    """Encoded width of a row: fixed widths, and UTF-8 length of strings; nulls count nothing."""
    parts = [F.coalesce(F.octet_length(c), F.lit(0)) if t == "string" else F.when(F.col(c).isNotNull(), _WIDTH.get(t, 8)).otherwise(0) for c, t in df.dtypes]
    return reduce(lambda a, b: a + b, parts)


def shipped(left: DataFrame, right: DataFrame, side_names=("left", "right")) -> DataFrame:
    """(site, row_count, byte_count) of two relations as they leave their sites."""
    one = lambda df, n: df.agg(F.count(F.lit(1)).alias("row_count"), F.coalesce(F.sum(row_bytes(df)), F.lit(0)).cast("long").alias("byte_count")).select(F.lit(n).alias("site"), "row_count", "byte_count")
    return one(left, side_names[0]).unionByName(one(right, side_names[1]))


def candidate_pairs(left: DataFrame, right: DataFrame, left_block: list, right_block: list) -> DataFrame:
    """Pairs that blocking compares: sum over blocks of the products of their sizes, from two small counts."""
    n = len(left_block)
    count = lambda df, cols, out: df.groupBy(*(c.alias(f"_b{i}") for i, c in enumerate(cols))).agg(F.count(F.lit(1)).alias(out))
    both = count(left, left_block, "n1").join(count(right, right_block, "n2"), [f"_b{i}" for i in range(n)])
    return both.agg(F.coalesce(F.sum(F.col("n1") * F.col("n2")), F.lit(0)).cast("long").alias("candidate_pairs"), F.count(F.lit(1)).alias("blocks"))


def estimated_pairs(left: DataFrame, right: DataFrame, spec: JoinSpec, largest: bool = False) -> int:
    """Pairs that blocking compares in all branches of a join (or in its largest block), from counts by blocking values: a bounded attribute counts by bin and
    both bins beside it, and the branches of unknown values by what they still block on."""
    from mergewise.plans.spec import Related, attach

    total = 0
    if spec.compatible:
        return min(left.count(), right.count())
    for lcond, rcond, known in ej.branches(spec):
        l, r = left if lcond is None else left.where(lcond), right if rcond is None else right.where(rcond)  # noqa: E741
        lk, rk, band = [], [], None
        for a in spec.shared():
            tag = a.coarse if isinstance(a, Related) else a.name
            if tag not in known:
                continue
            if isinstance(a, Related):
                r = attach(r, f"r_{a.fine}", a.above(), "array<string>", "_all").withColumn(f"_p_{tag}", F.explode("_all")).drop("_all")
                lk.append(F.col(f"l_{a.coarse}"))
                rk.append(F.col(f"_p_{tag}"))
            elif a.dominant and a.distance == "abs":
                lk.append(F.col(f"l_{a.name}"))
                rk.append(F.col(f"r_{a.name}"))
            elif band is None and a.bound and a.distance == "abs":
                band = a
        if band is not None:
            place = lambda c: F.floor(F.col(c) / (band.bound * (1 + ej.MAX_SPREAD) + 1e-9))  # noqa: E731, B023
            r = r.withColumn("_bin", F.explode(F.array(*(place(f"r_{band.name}") + d for d in (-1, 0, 1)))))
            lk.append(place(f"l_{band.name}"))
            rk.append(F.col("_bin"))
        if not lk:
            lk, rk = [F.lit(0)], [F.lit(0)]
        count = lambda df, cols, n: df.groupBy(*(c.alias(f"_b{i}") for i, c in enumerate(cols))).agg(F.count(F.lit(1)).alias(n))
        both = count(l, lk, "n1").join(count(r, rk, "n2"), [f"_b{i}" for i in range(len(lk))])
        n = int(both.agg((F.max if largest else F.sum)(F.col("n1") * F.col("n2"))).first()[0] or 0)
        total = max(total, n) if largest else total + n
    return total


def difference(a: DataFrame, b: DataFrame, keys: list[str], value: str = "poss") -> DataFrame:
    """missing (in b only), extra (in a only) and the largest deviation of value between two results with the same keys."""
    x, y = a.select(*keys, F.col(value).alias("va")), b.select(*keys, F.col(value).alias("vb"))
    j = x.join(y, keys, "full")
    return j.agg(
        F.count_if(F.col("va").isNull()).alias("missing"), F.count_if(F.col("vb").isNull()).alias("extra"),
        F.round(F.coalesce(F.max(F.abs(F.col("va") - F.col("vb"))), F.lit(0.0)), 6).alias("max_deviation"),
    )


def conflicts(matched: DataFrame, spec: JoinSpec) -> DataFrame:
    """(attribute, pairs, conflicts, rate) for every common attribute."""
    names = [a.name for a in spec.common if isinstance(a, Common)]
    all_ = matched.agg(F.count(F.lit(1)).alias("pairs"), *(F.count_if(F.col(f"l_{n}") != F.col(f"r_{n}")).alias(f"_{n}") for n in names))
    rows = all_.select("pairs", F.explode(F.array(*(F.struct(F.lit(n).alias("attribute"), F.col(f"_{n}").alias("conflicts")) for n in names))).alias("r"))
    return rows.select("r.attribute", "pairs", "r.conflicts", F.round(F.col("conflicts") / F.col("pairs"), 6).alias("rate"))


def precision_recall(pairs: DataFrame, truth: DataFrame, keys: list[str]) -> DataFrame:
    """found, actual, correct, precision and recall of matched pairs against true pairs."""
    p, t = pairs.select(*keys).distinct().withColumn("_p", F.lit(1)), truth.select(*keys).distinct().withColumn("_t", F.lit(1))
    n = p.join(t, keys, "full").agg(F.count("_p").alias("found"), F.count("_t").alias("actual"), F.count_if(F.col("_p").isNotNull() & F.col("_t").isNotNull()).alias("correct"))
    return n.select("*", F.round(F.col("correct") / F.col("found"), 6).alias("precision"), F.round(F.col("correct") / F.col("actual"), 6).alias("recall"))


@dataclass(frozen=True)
class Shipping:
    plan: str
    cost: float


def choose_shipping(left_rows: int, left_width: float, right_rows: int, right_width: float, left_keys: int, right_keys: int, key_width: float, left_match: float, right_match: float) -> Shipping:
    """Cheapest of: both to a third site, the smaller to the larger, or keys one way and matching rows back. Costs are bytes sent."""
    lb, rb = left_rows * left_width, right_rows * right_width
    options = {
        "both_to_third": lb + rb, "left_to_right": lb, "right_to_left": rb,
        "keys_of_left_then_right_rows": left_keys * key_width + rb * right_match, "keys_of_right_then_left_rows": right_keys * key_width + lb * left_match,
    }
    best = min(options, key=lambda k: (options[k], k))
    return Shipping(best, options[best])


def shipping_plan(left: DataFrame, right: DataFrame, spec: JoinSpec, plan=None) -> Shipping:
    """The cheapest way to bring two sites' relations together, from their measured rows, bytes, distinct blocking values and rows with a partner's value."""
    from mergewise.operators.baselines import blocking_keys

    l, r = ej.sites(left, right, spec, plan)  # noqa: E741
    size = {x["site"]: x for x in shipped(l, r).collect()}
    keys = blocking_keys(l, r, spec, False)
    ln, rn = size["left"]["row_count"], size["right"]["row_count"]
    lw, rw = (size[s]["byte_count"] / max(1, size[s]["row_count"]) for s in ("left", "right"))
    if keys is None:
        return choose_shipping(ln, lw, rn, rw, ln, rn, max(lw, rw), 1.0, 1.0)
    lk, rk, ls, rs = keys
    width = row_bytes(ls.select("_s.*"))
    lkeys, rkeys = (x.select("_s.*").agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(width), F.lit(0)).alias("b")).first() for x in (ls, rs))
    found = [a.join(b, "_s", "left_semi").count() for a, b in ((lk, rs), (rk, ls))]
    key_width = (lkeys["b"] + rkeys["b"]) / max(1, lkeys["n"] + rkeys["n"])
    return choose_shipping(ln, lw, rn, rw, lkeys["n"], rkeys["n"], key_width, found[0] / max(1, ln), found[1] / max(1, rn))


def expected_aggregates(selected: DataFrame, group: list[str], value) -> DataFrame:
    """Over uncertain answers: certain and possible counts, expected count, expected sum of value."""
    return selected.groupBy(*group).agg(
        F.count_if(F.col("poss") >= 1 - 1e-12).alias("certain_count"), F.count(F.lit(1)).alias("possible_count"),
        F.round(F.sum("poss"), 6).alias("expected_count"), F.round(F.sum(F.col("poss") * value), 2).alias("expected_sum"),
    )


def shipped_by(left: DataFrame, right: DataFrame, spec: JoinSpec, plan) -> tuple[int, int]:
    l, r = ej.sites(left, right, spec, plan)  # noqa: E741
    return l.count(), r.count()
