"""Relational operators around the joins: as-of, skew-proof and interval joins, extended projection and union of integrated relations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from mergewise.functions import partial_values as pv


def asof_join(left: DataFrame, right: DataFrame, by: list[str], left_time: str, right_time: str, keep: list[str]) -> DataFrame:
    """Each left row with the latest right row at or before its time: one union and one window, no pair is formed."""
    r_cols = [right_time, *keep]
    names = [c for c in left.columns if c not in by]
    l = left.select(*by, F.col(left_time).alias("_t"), F.lit(1).alias("_side"), F.struct(*names).alias("_l"), F.lit(None).cast(right.select(F.struct(*r_cols)).schema[0].dataType).alias("_r"))  # noqa: E741
    r = right.select(*by, F.col(right_time).alias("_t"), F.lit(0).alias("_side"), F.lit(None).cast(l.schema["_l"].dataType).alias("_l"), F.struct(*r_cols).alias("_r"))
    w = Window.partitionBy(*by).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = l.unionByName(r).withColumn("_r", F.last("_r", ignorenulls=True).over(w)).where("_side = 1")
    return out.select(*by, "_l.*", *(F.col(f"_r.{c}").alias(c) for c in r_cols))


def salted_join(left: DataFrame, right: DataFrame, keys: list[str], salts: int, how: str = "inner") -> DataFrame:
    """Equi-join whose hot keys are spread: left rows draw a salt from their own values, the right side is repeated for each salt."""
    salt = F.pmod(F.xxhash64(*left.columns), F.lit(salts)).cast("int")
    l = left.withColumn("_salt", salt)  # noqa: E741
    r = right.withColumn("_salt", F.explode(F.array(*(F.lit(i) for i in range(salts)))))
    return l.join(r, [*keys, "_salt"], how).drop("_salt")


def extended_project(selected: DataFrame, columns: list[str]) -> DataFrame:
    """Projection of uncertain tuples: equal rows merge and keep their largest possibility."""
    return selected.groupBy(*columns).agg(F.max("poss").alias("poss"))


def extended_union(a: DataFrame, b: DataFrame, key: str, attrs: list[str]) -> DataFrame:
    """Union of two integrated relations: entities in both have their partial values combined."""
    x = a.select(F.col(key), *(F.col(c).alias(f"_a_{c}") for c in attrs))
    y = b.select(F.col(key), *(F.col(c).alias(f"_b_{c}") for c in attrs))
    both = x.join(y, key, "full")
    merged = lambda c: F.when(F.col(f"_a_{c}").isNull(), F.col(f"_b_{c}")).when(F.col(f"_b_{c}").isNull(), F.col(f"_a_{c}")).otherwise(pv.pv_combine(F.col(f"_a_{c}"), F.col(f"_b_{c}")))
    return both.select(key, *(merged(c).alias(c) for c in attrs))


def latest(df: DataFrame, key: list[str], order: list) -> DataFrame:
    """The newest version of each key."""
    return df.withColumn("_n", F.row_number().over(Window.partitionBy(*key).orderBy(*order))).where("_n = 1").drop("_n")
