"""Mixing sources to token targets by entropy balancing.

Documents get rates r = min(cap, exp(lambda(source) + mu(length class))): of all rates below the cap that meet the margins, those nearest in
entropy to rate 1. Each source's tokens meet its target exactly. The length classes (powers of LENGTH_STEP words) shall keep the shares that they have in
the corpus, so that favouring a source does not change how long the mix's documents are; where caps and targets leave no such rates, a small
quadratic price on the multipliers gives the nearest ones.

The convex dual is solved by Newton steps. For given class multipliers every source's own multiplier has a closed form, so the steps are taken on
the class multipliers alone (where caps leave a class's goal out of reach only the price bounds its multiplier, which then is large): Spark sums the dual's value, gradient and Hessian (with the sources' block eliminated; tokens whose rate stands at the cap
do not move) over the sources for several step lengths at once, and the largest step that lowers the dual enough is kept. Only those
sums reach the driver.

Rates are then rounded into copies by cell (source and class): everyone gets the whole part, and the fractional part goes to the documents
with the smallest stable hash until the cell's tokens are used up; at most one document in a cell takes part of a copy. The cut is found in two
steps (token sums by hash bucket, then an ordered window inside the one bucket that holds the cut), so no task ever sees a whole source.

Defined cases: null texts have size 0 and take 0; a null source is a source of its own; an empty table gives an empty result; equal rows share
a hash and are ordered by id and size; sources whose sizes are all zero have target 0; whole texts of any length are counted; ids of any ordered
type may repeat or be null; other columns are not read. Sources are ranked on the driver, at most MAX_SOURCES of them; dual steps that end without a
minimum raise.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from mergewise.llm.common import stage, sum_arrays, word_count

MAX_SOURCES = 200_000
#: Length classes, and the factor between their bounds.
CLASSES, LENGTH_STEP = 8, 4
#: Price on the class multipliers, as a share of the mix's tokens for each class.
PRICE = 1e-3
#: Buckets of the stable hash in which a cell's cut is searched, as bits.
CUT_BITS = 10
#: Cells up to which their table is sent to all tasks instead of being shuffled.
SENT_CELLS = 100_000
_STEPS = (1.0, 0.5, 0.25, 0.0625, 0.004)


def capped_shares(sizes: np.ndarray, weights: np.ndarray, total: float, cap: float) -> np.ndarray:
    """Share total by weight; shares stop at cap times the size, and what is over is shared again among the others."""
    out, open_ = np.zeros(len(sizes)), np.ones(len(sizes), bool)
    left = float(total)
    while open_.any():
        share = left * weights / weights[open_].sum()
        over = open_ & (share > cap * sizes)
        if not over.any():
            out[open_] = share[open_]
            break
        out[over] = cap * sizes[over]
        left -= float(out[over].sum())
        open_ &= ~over
    return out


def source_multipliers(tokens: np.ndarray, goal: np.ndarray, mu: np.ndarray, cap: float) -> np.ndarray:
    """lambda of each source (row) with sum over classes of tokens * min(cap, exp(lambda + mu)) equal to its goal.

    Classes reach the cap in the order of their multipliers; the closed form for each number of capped classes is tried, and the first that agrees with itself is it.
    """
    by = np.argsort(-mu, kind="stable")
    t, m, top = tokens[:, by], mu[by], np.log(cap)
    out = np.full(len(t), top - mu.min() if len(mu) else 0.0)
    free = goal < cap * t.sum(axis=1) * (1 - 1e-12)  # the others have all classes at the cap
    for j in range(len(m)):
        left = goal - cap * t[:, :j].sum(axis=1)
        weight = t[:, j:] @ np.exp(m[j:] - m[j])  # multipliers may be in the thousands
        with np.errstate(divide="ignore", invalid="ignore", over="ignore"):
            lam = np.log(left / weight) - m[j]
        fits = free & (weight > 0) & (left > 0) & (lam + m[j] <= top)
        out[fits] = lam[fits]
        free &= ~fits
    return np.where(goal > 0, out, -700.0)


def dual_sums(tokens: np.ndarray, goal: np.ndarray, mu: np.ndarray, cap: float) -> np.ndarray:
    """The sources' part of the dual's value, gradient and Hessian in the class multipliers, in one vector."""
    k, top = len(mu), np.log(cap)
    lam = source_multipliers(tokens, goal, mu, cap)
    eta = lam[:, None] + mu
    rate = np.exp(np.minimum(eta, top))
    mass = tokens * rate
    free = eta < top - 1e-12  # rounding makes no class at the cap move
    moving = mass * free
    value = (tokens * np.where(free, rate, cap * (1 + eta - top))).sum() - (lam * goal).sum()
    own = moving.sum(axis=1)
    scaled = moving / np.where(own > 0, own, 1.0)[:, None]
    hessian = np.diag(moving.sum(axis=0)) - scaled.T @ moving
    return np.concatenate([[value], mass.sum(axis=0), hessian.ravel()]) if len(tokens) else np.zeros(1 + k + k * k)


def _matrix(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    return np.array(batch.column("tokens").to_pylist(), float).reshape(batch.num_rows, -1), np.asarray(batch.column("goal"), float)


def balance(sources: DataFrame, class_goals: np.ndarray, cap: float, price: float = PRICE, steps: int = 60, tol: float = 1e-7) -> np.ndarray:
    """Class multipliers that minimise the dual. sources: tokens (array by class) and goal of each source."""
    k, total = len(class_goals), float(class_goals.sum())
    ridge = price * max(total, 1.0) / k
    size = 1 + k + k * k
    slim = sources.select("tokens", "goal")

    def at(mus: list[np.ndarray]) -> list[tuple[float, np.ndarray, np.ndarray]]:
        def part(batches):
            out = np.zeros(size * len(mus))
            for b in batches:
                out += np.concatenate([dual_sums(*_matrix(b), mu, cap) for mu in mus])
            return out

        got = sum_arrays(slim, part, size * len(mus), np.float64).reshape(len(mus), size)
        return [(x[0] - mu @ class_goals + ridge / 2 * mu @ mu, x[1 : 1 + k] - class_goals + ridge * mu, x[1 + k :].reshape(k, k) + ridge * np.eye(k)) for x, mu in zip(got, mus)]

    mu = np.zeros(k)
    value, slope, curve = at([mu])[0]
    for _ in range(steps):
        if np.abs(slope).max(initial=0.0) <= tol * max(total, 1.0):
            return mu
        way = np.linalg.solve(curve, -slope)
        tried = [mu + t * way for t in _STEPS]
        found = at(tried)
        better = [i for i, (v, _, _) in enumerate(found) if v <= value + 1e-4 * _STEPS[i] * (slope @ way)]
        if not better:
            if -(slope @ way) <= 1e-12 * max(total, 1.0):  # nothing left to gain but rounding
                return mu
            break
        mu, (value, slope, curve) = tried[better[0]], found[better[0]]
    raise RuntimeError(f"the dual has no minimum after {steps} steps: largest gap {np.abs(slope).max():.3g} of {total:.3g} tokens")


def cell_plan(sources: DataFrame, mu: np.ndarray, cap: float) -> DataFrame:
    """For each cell with tokens: its source's size and target, rate, whole copies, and the tokens that the fractional part still takes; a source's cells add up to its rounded target."""

    def run(batches):
        for b in batches:
            tokens, goal = _matrix(b)
            rate = np.exp(np.minimum(source_multipliers(tokens, goal, mu, cap)[:, None] + mu, np.log(cap)))
            upto = np.rint(np.cumsum(tokens * rate, axis=1))
            upto[:, -1:] = np.rint(goal)[:, None]
            want = np.diff(upto, axis=1, prepend=0)
            copies = np.floor(rate + 1e-9)
            rest = np.clip(want - copies * tokens, 0, tokens)
            rows, cls = np.nonzero(tokens > 0)
            at = pa.array(rows)
            yield pa.RecordBatch.from_arrays(
                [b.column("_s").take(at), pa.array(cls.astype(np.int32)), pa.array(tokens.sum(axis=1)[rows].astype(np.int64)), pa.array(goal[rows]), pa.array(rate[rows, cls]), pa.array(copies[rows, cls].astype(np.int64)), pa.array(rest[rows, cls].astype(np.int64))],
                names=["_s", "_k", "source_size", "target", "rate", "copies", "rest"],
            )

    return sources.select("_s", "tokens", "goal").mapInArrow(run, "_s string, _k int, source_size long, target double, rate double, copies long, rest long")


def mix_sources(df: DataFrame, id_col: str, source_col: str, text_col: str, weights=(3.0, 1.0, 2.0), share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """id, size, source_size, target (the source's), rate, copies (whole part given to all of the cell), taken: words that the mix takes of each document, source and length_class."""
    spark = df.sparkSession
    words = word_count(F.col(text_col))
    sized = df.select(F.col(id_col).alias("_id"), F.col(source_col).cast("string").alias("_source"), words.alias("_size"), F.shiftrightunsigned(F.xxhash64(F.col(id_col), F.coalesce(F.col(text_col), F.lit(""))), 11).alias("_u"))
    sized = stage(sized.withColumn("_class", sum((F.col("_size") >= LENGTH_STEP**i).cast("int") for i in range(1, CLASSES))), "sizes")
    by_class = [F.sum(F.when(F.col("_class") == k, F.col("_size")).otherwise(0)) for k in range(CLASSES)]
    sums = stage(sized.groupBy(F.col("_source").alias("_s")).agg(F.array(*by_class).alias("tokens")), "sources")
    n = sums.count()
    if n > MAX_SOURCES:
        raise ValueError(f"{n} sources; at most {MAX_SOURCES} can be ranked")
    rows = sorted(sums.collect(), key=lambda r: (r["_s"] is None, r["_s"] or ""))
    tokens = np.array([r["tokens"] for r in rows], float).reshape(len(rows), CLASSES)
    sizes = tokens.sum(axis=1)
    target = capped_shares(sizes, np.array([weights[i % len(weights)] for i in range(n)], float), share * sizes.sum(), cap)
    sources = spark.createDataFrame([(r["_s"], r["tokens"], float(t)) for r, t in zip(rows, target)], "_s string, tokens array<long>, goal double").repartition(max(1, n // 2000))
    mu = balance(sources, share * tokens.sum(axis=0) * (target.sum() / max(share * sizes.sum(), 1e-12)), cap) if sizes.sum() > 0 else np.zeros(CLASSES)
    rates = stage(cell_plan(sources, mu, cap), "cells")
    sent = F.broadcast if n * CLASSES <= SENT_CELLS else lambda x: x
    same = lambda a, b: F.col(a).eqNullSafe(F.col(b))
    bucket = F.shiftright(F.col("_u"), 53 - CUT_BITS).cast("int")
    by_bucket = sized.groupBy("_source", "_class", bucket.alias("_b")).agg(F.sum("_size").alias("tokens"))
    run = Window.partitionBy("_source", "_class").orderBy("_b").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    run_sums = by_bucket.withColumn("upto", F.sum("tokens").over(run)).join(sent(rates.select("_s", "_k", "rest")), same("_source", "_s") & (F.col("_class") == F.col("_k")))
    cut = run_sums.where(F.col("upto") >= F.col("rest")).groupBy(F.col("_source").alias("_cs"), F.col("_class").alias("_ck")).agg(F.min(F.struct("_b", (F.col("rest") - F.col("upto") + F.col("tokens")).alias("left"))).alias("cut"))
    plan = stage(rates.join(cut, same("_s", "_cs") & (F.col("_k") == F.col("_ck")), "left").drop("_cs", "_ck"), "rates")
    joined = sized.join(sent(plan), same("_source", "_s") & (F.col("_class") == F.col("_k")), "left").withColumn("_b", bucket)
    # documents without words have a cell only if their source has other documents of their class with words; they take nothing
    goals = sources.select(F.col("_s").alias("_gs"), F.col("goal"), F.aggregate("tokens", F.lit(0).cast("long"), lambda a, x: a + x).alias("all"))
    joined = joined.join(sent(goals), same("_source", "_gs"), "left")
    split = joined.withColumn("_side", F.when(F.col("cut").isNull() | (F.col("_b") < F.col("cut._b")), 1).when(F.col("_b") > F.col("cut._b"), -1).otherwise(0))
    order = Window.partitionBy("_source", "_class").orderBy("_u", "_id", "_size").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    edge = split.where("_side = 0").withColumn("_before", F.sum("_size").over(order) - F.col("_size"))
    edge = edge.withColumn("_extra", F.greatest(F.lit(0), F.least(F.col("_size"), F.col("cut.left") - F.col("_before"))))
    clear = split.where("_side <> 0").withColumn("_before", F.lit(0).cast("long")).withColumn("_extra", F.when((F.col("_side") == 1) & (F.col("rest") > 0), F.col("_size")).otherwise(F.lit(0)).cast("long"))
    out = clear.unionByName(edge)
    return out.select(
        F.col("_id").alias(id_col), F.col("_size").alias("size"), F.col("all").alias("source_size"), F.col("goal").alias("target"), F.coalesce("rate", F.lit(0.0)).alias("rate"), F.coalesce("copies", F.lit(0)).cast("long").alias("copies"),
        (F.col("_size") * F.coalesce("copies", F.lit(0)) + F.col("_extra")).cast("long").alias("taken"), F.col("_source").alias("source"), F.col("_class").alias("length_class"),
    )
