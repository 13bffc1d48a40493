"""Partial values: probability distributions over candidate values, held as struct<atoms: array<struct<v, p>>, rest: double>.

atoms are sorted by v and unique; rest is mass spread evenly over the attribute's registered domain (all of it for a null), so an
unknown value costs nothing until it is expanded. Everything here is a built-in column expression.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.column import Column


def _pv(atoms: Column, rest: Column) -> Column:
    return F.struct(atoms.alias("atoms"), rest.alias("rest"))


def _atom(v: Column, p) -> Column:
    return F.struct(v.alias("v"), (p if isinstance(p, Column) else F.lit(float(p))).alias("p"))


def pv_of(value: Column) -> Column:
    """Definite value as one candidate; null as an unknown value."""
    none = F.filter(F.array(_atom(value, 1.0)), lambda x: F.lit(False))
    return F.when(value.isNull(), _pv(none, F.lit(1.0))).otherwise(_pv(F.array(_atom(value, 1.0)), F.lit(0.0)))


def pv_uniform(values: Column) -> Column:
    """Equal mass on each element of an array column."""
    n = F.size(values)
    return _pv(F.transform(F.array_sort(values), lambda v: _atom(v, F.lit(1.0) / n)), F.when(n > 0, 0.0).otherwise(1.0))


def pv_merge(atoms: Column) -> Column:
    """Candidates of an atom array with equal values added up, in value order."""
    values = F.array_sort(F.array_distinct(F.transform(atoms, lambda x: x["v"])))
    return F.transform(values, lambda v: _atom(v, F.aggregate(F.filter(atoms, lambda x: x["v"] == v), F.lit(0.0), lambda s, x: s + x["p"])))


def pv_combine(a: Column, b: Column, weight: float = 0.5) -> Column:
    """Union of the candidates; weight times a's mass plus the rest times b's."""
    scale = lambda pv, w: F.transform(pv["atoms"], lambda x: _atom(x["v"], x["p"] * w))
    return _pv(pv_merge(F.concat(scale(a, weight), scale(b, 1 - weight))), a["rest"] * weight + b["rest"] * (1 - weight))


def pv_combine_scalars(a: Column, b: Column) -> Column:
    """pv_combine for two plain values: one comparison, at most two candidates."""
    none = F.filter(F.array(_atom(a, 1.0)), lambda x: F.lit(False))
    lone = F.array(_atom(F.coalesce(a, b), 0.5))
    two = F.array(_atom(F.least(a, b), 0.5), _atom(F.greatest(a, b), 0.5))
    return (
        F.when(a.isNull() & b.isNull(), _pv(none, F.lit(1.0)))
        .when(a.isNull() | b.isNull(), _pv(lone, F.lit(0.5)))
        .when(a == b, _pv(F.array(_atom(a, 1.0)), F.lit(0.0)))
        .otherwise(_pv(two, F.lit(0.0)))
    )


def pv_expand(pv: Column, domain: Column) -> Column:
    """Explicit form: rest spread over the domain (an array column)."""
    n = F.size(domain)
    spread = F.transform(domain, lambda v: _atom(v, pv["rest"] / n))
    return F.when(pv["rest"] > 0, _pv(pv_merge(F.concat(pv["atoms"], spread)), F.lit(0.0))).otherwise(pv)


def pv_prob(pv: Column, value: Column, domain_size: int | None = None) -> Column:
    own = F.aggregate(F.filter(pv["atoms"], lambda x: x["v"] == value), F.lit(0.0), lambda s, x: s + x["p"])
    return own + (pv["rest"] / domain_size if domain_size else F.lit(0.0))


def pv_sat(pv: Column, test: Callable[[Column], Column], domain_share: float = 0.0) -> Column:
    """Probability that the true value passes test; domain_share: share of the domain that passes."""
    return F.aggregate(F.filter(pv["atoms"], lambda x: test(x["v"])), F.lit(0.0), lambda s, x: s + x["p"]) + pv["rest"] * F.lit(float(domain_share))


def pv_generalize(pv: Column, parent: Callable[[Column], Column]) -> Column:
    """Candidates replaced by their parents, masses added."""
    return _pv(pv_merge(F.transform(pv["atoms"], lambda x: _atom(parent(x["v"]), x["p"]))), pv["rest"])


def pv_mode(pv: Column) -> Column:
    """Most likely candidate; the smallest of equals. Null if there is none."""
    top = F.array_max(F.transform(pv["atoms"], lambda x: x["p"]))
    return F.try_element_at(F.filter(pv["atoms"], lambda x: x["p"] == top), F.lit(1))["v"]


def pv_mean(pv: Column) -> Column:
    """Expected value over the candidates' mass."""
    total = F.aggregate(pv["atoms"], F.lit(0.0), lambda s, x: s + x["p"])
    return F.aggregate(pv["atoms"], F.lit(0.0), lambda s, x: s + x["p"] * x["v"].cast("double")) / total


def pv_entropy(pv: Column, domain_size: int | None = None) -> Column:
    """Entropy in bits; rest counts as spread over domain_size values."""
    own = F.aggregate(pv["atoms"], F.lit(0.0), lambda s, x: s - x["p"] * F.log2(x["p"]))
    if not domain_size:
        return own
    return own + F.when(pv["rest"] > 0, -pv["rest"] * F.log2(pv["rest"] / domain_size)).otherwise(0.0)


def pv_is_definite(pv: Column) -> Column:
    return (pv["rest"] == 0) & (F.size(pv["atoms"]) == 1)


def pv_support(pv: Column) -> Column:
    return F.size(pv["atoms"])


def pv_explode(df: DataFrame, pv: str, keep: list[str], value: str = "v", prob: str = "p") -> DataFrame:
    """One row for each candidate; an unknown value gives one row with a null candidate and its rest."""
    atoms = F.concat(F.transform(pv + ".atoms", lambda x: F.struct(x["v"].alias("v"), x["p"].alias("p"))), F.filter(F.array(F.struct(F.get(F.transform(pv + ".atoms", lambda x: x["v"]), F.lit(-1)).alias("v"), F.col(pv + ".rest").alias("p"))), lambda x: x["p"] > 0))
    return df.select(*keep, F.explode(atoms).alias("_a")).select(*keep, F.col("_a.v").alias(value), F.col("_a.p").alias(prob))


def pv_collect(df: DataFrame, keys: list[str], value: str, prob: str, out: str) -> DataFrame:
    """Rows of candidates back into one partial value for each key (groups hold one value's candidates)."""
    atoms = F.collect_list(F.when(F.col(value).isNotNull(), _atom(F.col(value), F.col(prob))))
    rest = F.coalesce(F.sum(F.when(F.col(value).isNull(), F.col(prob))), F.lit(0.0))
    return df.groupBy(*keys).agg(_pv(pv_merge(atoms), rest).alias(out))


def invalid_pvs(df: DataFrame, pv: str, tolerance: float = 1e-9) -> DataFrame:
    """Rows whose partial value breaks the invariant: positive mass, unique sorted candidates, total one."""
    c = F.col(pv)
    values = F.transform(c["atoms"], lambda x: x["v"])
    total = F.aggregate(c["atoms"], F.lit(0.0), lambda s, x: s + x["p"]) + c["rest"]
    ok = (F.abs(total - 1.0) <= tolerance) & (values == F.array_sort(F.array_distinct(values))) & F.forall(c["atoms"], lambda x: x["p"] > 0)
    return df.where(~ok)
