"""Functions for SQL users: a table function that lists a partial value's candidates, an aggregate that merges sources, a user distance."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.udtf(returnType=T.StructType().add("value", T.StringType()).add("prob", T.DoubleType()))
class ExpandPartialValue:
    """Rows (value, prob) of a partial value given as atoms and rest; rest comes as a null value."""

    def eval(self, atoms, rest):
        for a in atoms or []:
            yield str(a["v"]), float(a["p"])
        if rest:
            yield None, float(rest)


@F.udtf(returnType=T.StructType().add("node", T.StringType()).add("leaf", T.StringType()).add("n_leaves", T.IntegerType()))
class HierarchyClosure:
    """Every (inner node, leaf) of a tree given as an array of child/parent structs."""

    def eval(self, edges):
        children: dict = {}
        for e in edges or []:
            children.setdefault(e["parent"], []).append(e["child"])

        def leaves(n):
            return [n] if n not in children else [x for c in children[n] for x in leaves(c)]

        for n in sorted(children):
            under = sorted(leaves(n))
            for x in under:
                yield n, x, len(under)


@F.pandas_udf(T.StringType())
def majority(values: pd.Series) -> str:
    """Most frequent value of many sources; the smallest of equals."""
    counts = values.dropna().value_counts()
    return None if counts.empty else sorted(counts[counts == counts.max()].index)[0]


@F.pandas_udf(T.DoubleType())
def shared_prefix(a: pd.Series, b: pd.Series) -> pd.Series:
    """Share of the longer string that both begin with: an example of a user's similarity."""

    def one(x, y):
        n = 0
        for p, q in zip(x, y):
            if p != q:
                break
            n += 1
        return n / max(len(x), len(y), 1)

    return pd.Series([None if x is None or y is None else one(x, y) for x, y in zip(a, b)], dtype="float64")


def register(spark: SparkSession) -> None:
    spark.udtf.register("expand_partial_value", ExpandPartialValue)
    spark.udtf.register("hierarchy_closure", HierarchyClosure)
    spark.udf.register("majority", majority)
    spark.udf.register("shared_prefix", shared_prefix)
