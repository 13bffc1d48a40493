"""Neighbourhood join: pairs whose join attributes have similarity at least alpha, within one domain or across a hierarchy.

Numeric distances become a bin equi-join with an exact residual, ordered domains the same over positions; tabulated domains join the table's
near pairs; hierarchies become equality with a node above. No plan compares all pairs unless theta_join is called. Tables are broadcast
only where their estimated size allows.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.column import Column

from mergewise.plans.predicates import Path
from mergewise.operators.entity_join import plan_bytes
from mergewise.plans.spec import BROADCAST_BYTES, Hierarchy, attach

EPS = 1e-9
#: Largest number of distinct values whose pairs are compared one by one.
MAX_VALUES = 1_000
#: Tasks that share one value's rows where pairs of values are expanded to pairs of rows.
SPREAD = 16


@dataclass(frozen=True)
class Numeric:
    """similarity 1 - |a - b| / longest."""

    longest: float


@dataclass(frozen=True)
class Ordered:
    """Similarity along a path of values with gaps."""

    path: Path
    longest: float | None = None


@dataclass(frozen=True)
class Tabulated:
    """Similarity from a table (x, y, d) of distances."""

    pairs: DataFrame
    longest: float


@dataclass(frozen=True)
class Hierarchical:
    """One side coarse (any inner node), the other fine. reference 'fine' specializes the coarse value, 'coarse' generalizes the fine one. coarse: the side with the coarse value."""

    hierarchy: Hierarchy
    reference: str = "fine"
    coarse: str = "left"


def radius(alpha: float, longest: float) -> float:
    return (1 - alpha) * longest


def band_join(left: DataFrame, right: DataFrame, a: str, b: str, width: float) -> DataFrame:
    """All pairs with |a - b| <= width: the smaller side goes into three bins, so every pair meets exactly once."""
    if width <= 0:
        return left.join(right, F.col(a) == F.col(b))
    w = width * (1 + 1e-6) + 1e-9
    place, three = (lambda c: F.floor(F.col(c) / w)), (lambda c: F.explode(F.array(*(F.floor(F.col(c) / w) + d for d in (-1, 0, 1)))))
    small_left = plan_bytes(left) < plan_bytes(right)
    l = left.withColumn("_bin", three(a) if small_left else place(a))  # noqa: E741
    r = right.withColumn("_rbin", place(b) if small_left else three(b))
    return l.join(r, (F.col("_bin") == F.col("_rbin")) & (F.abs(F.col(a) - F.col(b)) <= width + EPS)).drop("_bin", "_rbin")


def near_values(spark, sim, alpha: float) -> DataFrame:
    """(x, y, sim) of value pairs within reach."""
    if isinstance(sim, Tabulated):
        return sim.pairs.where(F.col("d") <= radius(alpha, sim.longest) + EPS).select("x", "y", (1 - F.col("d") / sim.longest).alias("sim"))
    p, longest = sim.path, sim.longest or sim.path.longest
    if len(p.values) > MAX_VALUES:
        raise ValueError("too many values for a driver table; give distances as a table")
    rows = [(x, y, 1 - p.distance(x, y) / longest) for x in p.values for y in p.values if p.distance(x, y) <= radius(alpha, longest) + EPS]
    return spark.createDataFrame(rows, f"x {_kind(p.values[0])}, y {_kind(p.values[0])}, sim double")


def _kind(v) -> str:
    return {str: "string", int: "long", float: "double"}[type(v)]


def _sent(table: DataFrame) -> DataFrame:
    """table with a broadcast hint if the optimiser's estimate allows; else Spark chooses the join as it runs."""
    return F.broadcast(table) if plan_bytes(table) <= BROADCAST_BYTES else table


def _salted(left: DataFrame, right: DataFrame, a: str, b: str, salts: int) -> DataFrame:
    """Equi-join in which salts tasks share a value's rows: left rows draw one, right rows are repeated for each."""
    if salts <= 1:
        return left.join(right, F.col(a) == F.col(b))
    l = left.withColumn("_salt", F.pmod(F.xxhash64(*left.columns), F.lit(salts)))  # noqa: E741
    r = right.withColumn("_rsalt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return l.join(r, (F.col(a) == F.col(b)) & (F.col("_salt") == F.col("_rsalt"))).drop("_salt", "_rsalt")


def neighborhood_join(left: DataFrame, right: DataFrame, a: str, b: str, sim, alpha: float, salts: int = 1) -> DataFrame:
    """Rows of left and right with sim(a, b) >= alpha, and sim. Column names of the two must differ. salts: tasks that share one value of a hierarchy or table."""
    if not 0 < alpha <= 1:
        raise ValueError("alpha lies in (0, 1]")
    clash = set(left.columns) & set(right.columns)
    if clash:
        raise ValueError(f"columns on both sides: {sorted(clash)}")
    if isinstance(sim, Numeric):
        out = band_join(left, right, a, b, radius(alpha, sim.longest))
        return out.withColumn("sim", 1 - F.abs(F.col(a) - F.col(b)) / F.lit(float(sim.longest)))
    if isinstance(sim, Hierarchical):
        h = sim.hierarchy
        on_left = sim.coarse == "left"
        (coarse, c), (fine, f) = ((left, a), (right, b)) if on_left else ((right, b), (left, a))
        coarse = attach(coarse, c, {n: k for n, k in h.leaf_counts().items() if n in h.children}, "int", "_leaves").where("_leaves is not null")
        above = {x: [n for n in h.path(x) if n in h.children] for x in h.leaf_list}
        if all(len(ns) == 1 for ns in above.values()):
            fine = attach(fine, f, {x: ns[0] for x, ns in above.items()}, "string", "_node")
        else:
            fine = attach(fine, f, above, "array<string>", "_all").withColumn("_node", F.explode("_all")).drop("_all")
        out = _salted(coarse, fine, c, "_node", salts) if on_left else _salted(fine, coarse, "_node", c, salts)
        score = (F.lit(1.0) + F.lit(1.0) / F.col("_leaves")) / 2 if sim.reference == "fine" else F.lit(1.0)
        return out.withColumn("sim", score).where(F.col("sim") >= alpha - EPS).drop("_node", "_leaves")
    if isinstance(sim, Ordered):
        at, longest = sim.path.positions, float(sim.longest or sim.path.longest)
        out = band_join(attach(left, a, at, "double", "_x"), attach(right, b, at, "double", "_y"), "_x", "_y", radius(alpha, longest))
        return out.withColumn("sim", 1 - F.abs(F.col("_x") - F.col("_y")) / F.lit(longest)).drop("_x", "_y")
    near = _sent(near_values(left.sparkSession, sim, alpha))
    return _salted(left.join(near, F.col(a) == F.col("x")), right, "y", b, salts).drop("x", "y")


def theta_join(left: DataFrame, right: DataFrame, similarity: Callable[[], Column], alpha: float) -> DataFrame:
    """The definition itself: every pair is compared. For small inputs and as ground truth."""
    return left.crossJoin(right).withColumn("sim", similarity()).where(F.col("sim") >= alpha - EPS)


def value_join(left: DataFrame, right: DataFrame, a: str, b: str, distance: Callable[[Column, Column], Column], longest: float, alpha: float) -> DataFrame:
    """Any distance on a bounded domain: distinct values are compared (at most MAX_VALUES on each side), rows are equi-joined."""
    xs = left.select(F.col(a).alias("x")).distinct()
    ys = right.select(F.col(b).alias("y")).distinct()
    if xs.limit(MAX_VALUES + 1).count() > MAX_VALUES or ys.limit(MAX_VALUES + 1).count() > MAX_VALUES:
        raise ValueError(f"more than {MAX_VALUES} distinct values")
    table = xs.join(F.broadcast(ys), distance(F.col("x"), F.col("y")) <= radius(alpha, longest) + EPS).withColumn("d", distance(F.col("x"), F.col("y")).cast("double"))
    return neighborhood_join(left, right, a, b, Tabulated(table, longest), alpha)


def expected_similarity(left: DataFrame, right: DataFrame, lkey: str, rkey: str, sim: Ordered, alpha: float) -> DataFrame:
    """Partial values on both sides, as candidate rows (lkey, lv, lp) and (rkey, rv, rp): expected similarity of each pair, at least alpha."""
    near = F.broadcast(near_values(left.sparkSession, sim, EPS))
    return (
        left.join(near, F.col("lv") == F.col("x")).join(right, F.col("y") == F.col("rv"))
        .groupBy(lkey, rkey).agg(F.sum(F.col("lp") * F.col("rp") * F.col("sim")).alias("sim")).where(F.col("sim") >= alpha - EPS)
    )


def overlap_similarity(left: DataFrame, right: DataFrame, lkey: str, rkey: str, alpha: float) -> DataFrame:
    """Candidate rows in one domain: half the sum of both probabilities over shared candidates, at least alpha."""
    return left.join(right, F.col("lv") == F.col("rv")).groupBy(lkey, rkey).agg((F.sum(F.col("lp") + F.col("rp")) / 2).alias("sim")).where(F.col("sim") >= alpha - EPS)


def hierarchy_overlap(coarse: DataFrame, fine: DataFrame, ckey: str, fkey: str, hierarchy: Hierarchy, reference: str, alpha: float) -> DataFrame:
    """Partial values on both sides of a hierarchy, as candidate rows (ckey, lv, lp) and (fkey, rv, rp): half the sum of both probabilities over shared candidates.

    reference fine: coarse candidates are spread evenly over their leaves; coarse: fine candidates are added up under the nodes above them.
    """
    h = hierarchy
    if reference == "fine":
        spread = attach(coarse, "lv", {n: h.leaves(n) for n in {*h.children, *h.leaf_list}}, "array<string>", "_leaves")
        coarse = spread.select(ckey, F.explode("_leaves").alias("lv"), (F.col("lp") / F.size("_leaves")).alias("lp")).groupBy(ckey, "lv").agg(F.sum("lp").alias("lp"))
    else:
        up = attach(fine, "rv", {x: [n for n in h.path(x) if n in h.children] for x in h.leaf_list}, "array<string>", "_above")
        fine = up.select(fkey, F.explode("_above").alias("rv"), "rp").groupBy(fkey, "rv").agg(F.sum("rp").alias("rp"))
    return overlap_similarity(coarse, fine, ckey, fkey, alpha)


def class_pairs(left: DataFrame, right: DataFrame, a: str, b: str, near: Callable[[DataFrame, DataFrame], DataFrame]) -> DataFrame:
    """(a, b, sim) of the distinct values within reach: near gets each side's distinct values, so rows with equal values are compared once."""
    return near(left.select(a).distinct(), right.select(b).distinct()).select(a, b, "sim")


def expand(left: DataFrame, right: DataFrame, a: str, b: str, pairs: DataFrame) -> DataFrame:
    """Rows of both sides for value pairs (a, b, ...), whose other columns are computed before any row is repeated.

    Few values have most rows, so SPREAD tasks share each value: right rows draw one, left rows are repeated for each; small inputs are not coalesced to a few tasks.
    """
    near = pairs.select(F.col(a).alias("_a"), F.col(b).alias("_b"), *(c for c in pairs.columns if c not in (a, b)))
    tasks = int(left.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    l = left.join(_sent(near), F.col(a) == F.col("_a")).withColumn("_salt", F.explode(F.array(*map(F.lit, range(SPREAD)))))  # noqa: E741
    r = right.withColumn("_rsalt", F.pmod(F.xxhash64(*right.columns), F.lit(SPREAD)).cast("int"))
    l, r = l.repartition(tasks, "_b", "_salt"), r.repartition(tasks, F.col(b), F.col("_rsalt"))  # noqa: E741
    return l.join(r, (F.col("_b") == F.col(b)) & (F.col("_salt") == F.col("_rsalt"))).drop("_a", "_b", "_salt", "_rsalt")


def partner_totals(left: DataFrame, right: DataFrame, a: str, b: str, right_key: str, pairs: DataFrame) -> DataFrame:
    """Left rows that have partners, with their number, the sum of their keys and the least sim; no pair of rows is formed. pairs: (a, b, sim) of values."""
    held = right.groupBy(F.col(b).alias("_b")).agg(F.count(F.lit(1)).alias("_n"), F.sum(right_key).cast("long").alias("_sum"))
    near = pairs.select(F.col(a).alias("_a"), F.col(b).alias("_v"), "sim").join(held, F.col("_v") == F.col("_b"))
    totals = near.groupBy("_a").agg(F.sum("_n").alias("partners"), F.sum("_sum").alias("total"), F.min("sim").alias("sim"))
    return left.join(totals, F.col(a) == F.col("_a")).drop("_a")


def push_sides(left: DataFrame, right: DataFrame, preds) -> tuple[DataFrame, DataFrame]:
    """Side-qualified predicates applied below the join; all of them can go there."""
    for p in preds:
        if p.side == "left":
            left = left.where(p.column(F.col(p.attr)))
        elif p.side == "right":
            right = right.where(p.column(F.col(p.attr)))
        else:
            raise ValueError(f"[{p}] needs a side")
    return left, right


def active_longest(left: DataFrame, right: DataFrame, a: str, b: str) -> float:
    """Largest distance among the values present: one aggregation pass for each side."""
    both = left.select(F.col(a).alias("v")).union(right.select(F.col(b).alias("v"))).agg((F.max("v") - F.min("v")).cast("double"))
    return float(both.first()[0] or 0.0)


def knn(joined: DataFrame, left_key: str, right_key: str, k: int) -> DataFrame:
    """The k most similar partners of each left row within the join's reach; ties by right key."""
    order = Window.partitionBy(left_key).orderBy(F.desc("sim"), right_key)
    return joined.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


#: Shares of the reach that nearest tries, smallest first.
LEVELS = (1 / 4096, 1 / 64, 1.0)


def nearest(left: DataFrame, right: DataFrame, a: str, b: str, left_key: str, right_key: str, sim: Numeric, alpha: float, k: int) -> DataFrame:
    """knn of the numeric neighbourhood join, with fewer pairs: left rows with k partners in a part of the reach need no farther ones, the others try more of it, at last all.

    Of right rows with equal values only the k least keys can be among the k most similar.
    """
    right = right.withColumn("_nth", F.row_number().over(Window.partitionBy(b).orderBy(right_key))).where(F.col("_nth") <= k).drop("_nth")
    out, rest = None, left
    for share in LEVELS:
        least = 1 - (1 - alpha) * share if share < 1 else alpha
        found = knn(neighborhood_join(rest, right, a, b, sim, least), left_key, right_key, k)
        if share < 1:
            of_row = Window.partitionBy(left_key)
            found = found.withColumn("_worst", F.min("sim").over(of_row)).withColumn("_n", F.count(F.lit(1)).over(of_row)).where((F.col("_n") == k) & (F.col("_worst") >= least + 1e-12)).drop("_worst", "_n")
            rest = rest.join(found.where("rank = 1").select(F.col(left_key).alias("_done")), F.col(left_key) == F.col("_done"), "left_anti")
        out = found if out is None else out.unionByName(found)
    return out
