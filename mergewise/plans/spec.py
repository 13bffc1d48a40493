"""What a join needs to know about two sites' relations: keys, attribute roles, distances, bounds, domains and hierarchies."""

from __future__ import annotations

import json
from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.column import Column

from mergewise.plans.predicates import Domain, Pairs, Path

#: Entries of a lookup that are searched inside an expression; larger ones are joined.
INLINE_NODES = 500
#: Edges of a hierarchy that the driver holds to rewrite predicates.
MAX_EDGES = 200_000
#: Estimated bytes up to which a lookup is sent to all tasks instead of being shuffled.
BROADCAST_BYTES = 10 << 20


def attach(df: DataFrame, column: str, table: dict, kind: str, name: str) -> DataFrame:
    """df with table[column] as a new column (null where there is none): inside an expression for small tables, else by a left join, broadcast only if small."""
    if len(table) <= INLINE_NODES:
        lit = lambda v: F.array(*(F.lit(x) for x in v)) if isinstance(v, (list, tuple)) else F.lit(v)
        found = F.try_element_at(F.create_map(*(x for k, v in sorted(table.items()) for x in (F.lit(k), lit(v)))), F.col(column)) if table else F.lit(None)
        return df.withColumn(name, found.cast(kind))
    key = {str: "string", int: "long", float: "double"}[type(next(iter(table)))]
    rows = df.sparkSession.createDataFrame(list(table.items()), f"_key {key}, `{name}` {kind}")
    size = sum(len(str(k)) + (sum(map(len, v)) if isinstance(v, (list, tuple)) else 8) + 32 for k, v in table.items())
    return df.join(F.broadcast(rows) if size <= BROADCAST_BYTES else rows, F.col(column) == F.col("_key"), "left").drop("_key")


class Hierarchy:
    """A tree of values given by (child, parent) edges of any depth; leaves are the fine domain."""

    def __init__(self, edges: list[tuple[str, str]]):
        if len(edges) > MAX_EDGES:
            raise ValueError(f"{len(edges)} edges; the driver holds at most {MAX_EDGES}")
        self.parent = dict(edges)
        if len(self.parent) != len(set(edges)):
            raise ValueError("children of different parents must not overlap")
        self.children: dict[str, list[str]] = {}
        for c, p in sorted(set(edges)):
            self.children.setdefault(p, []).append(c)
        self.leaf_list = sorted(c for c in self.parent if c not in self.children)

    @classmethod
    def of(cls, df: DataFrame) -> Hierarchy:
        rows = df.select("child", "parent").distinct().limit(MAX_EDGES + 1).collect()
        return cls([(r[0], r[1]) for r in rows])

    def leaves(self, node: str) -> list[str]:
        return [node] if node not in self.children else sorted(x for c in self.children[node] for x in self.leaves(c))

    def ancestor(self, leaf: str, of: set[str]) -> str | None:
        """The ancestor of leaf (or itself) among the nodes of."""
        while leaf is not None and leaf not in of:
            leaf = self.parent.get(leaf)
        return leaf

    def path(self, node: str) -> list[str]:
        """The nodes from the root to node."""
        out = [node]
        while out[-1] in self.parent:
            out.append(self.parent[out[-1]])
        return out[::-1]

    def paths(self) -> dict[str, list[str]]:
        return {n: self.path(n) for n in {*self.parent, *self.children}}

    def depths(self) -> dict[str, int]:
        return {n: len(p) for n, p in self.paths().items()}

    def leaf_counts(self) -> dict[str, int]:
        """Leaves under each node; a leaf has itself."""
        out: dict[str, int] = {}
        for leaf in self.leaf_list:
            for n in self.path(leaf):
                out[n] = out.get(n, 0) + 1
        return out

    def shares(self, holds: Callable[[str], bool]) -> dict[str, float]:
        """Share of each inner node's leaves for which holds is true."""
        total, good = self.leaf_counts(), {}
        for leaf in self.leaf_list:
            if holds(leaf):
                for n in self.path(leaf):
                    good[n] = good.get(n, 0) + 1
        return {n: good.get(n, 0) / total[n] for n in self.children}

    def coarse(self) -> list[str]:
        """Parents of leaves: the coarse domain of a two-level use."""
        return sorted({self.parent[x] for x in self.leaf_list})

    def parent_of(self, c: Column) -> Column:
        """generalize: a fine value's parent; null for others. For trees that fit into an expression; attach() serves larger ones."""
        return F.try_element_at(F.create_map(*(F.lit(x) for kv in sorted(self.parent.items()) for x in kv)), c)

    def _lookup(self, pairs: dict, c: Column) -> Column:
        return F.try_element_at(F.create_map(*(x for k, v in sorted(pairs.items()) for x in (F.lit(k), v))), c)

    def leaves_of(self, c: Column) -> Column:
        """specialize: the leaves under a coarse value, as an array."""
        return self._lookup({p: F.array(*(F.lit(x) for x in self.leaves(p))) for p in self.children}, c)

    def leaf_share(self, c: Column, holds: Callable[[str], bool]) -> Column:
        """Share of a coarse value's leaves for which holds is true."""
        shares = {}
        for p in self.children:
            under = self.leaves(p)
            shares[p] = F.lit(sum(map(holds, under)) / len(under))
        return self._lookup(shares, c)

    def closure(self, spark) -> DataFrame:
        """(node, leaf, n_leaves) of every inner node, for joins."""
        return spark.createDataFrame([(p, x, len(self.leaves(p))) for p in sorted(self.children) for x in self.leaves(p)], "node string, leaf string, n_leaves int")


@dataclass(frozen=True)
class KeyTable:
    """A conversion between two representations of a key that only a table can give: one row (right, left) for each key."""

    table: DataFrame
    right: str
    left: str

    def check(self) -> KeyTable:
        """Raise if a key of either side has two counterparts: one shuffle of the table for each side, and at most one row reaches the driver."""
        for c in (self.right, self.left):
            twice = self.table.where(F.col(c).isNotNull()).groupBy(c).count().where("count > 1").limit(1).collect()
            if twice:
                raise ValueError(f"{c} {twice[0][0]} has {twice[0]['count']} counterparts")
        return self

    def attach(self, df: DataFrame, key: str, name: str) -> DataFrame:
        """df with the left representation of its right key; rows without one get null and match nothing."""
        return df.join(self.table.select(F.col(self.right).alias("_right_key"), F.col(self.left).alias(name)), F.col(key) == F.col("_right_key"), "left").drop("_right_key")


@dataclass(frozen=True)
class Common:
    """An attribute both relations have. bound: largest distance that one entity's values may have (None: no bound, 0: dominant).

    distance: "abs", a Path, Pairs, or a function of two columns. longest: largest distance in the domain, for similarity kernels.
    """

    name: str
    left: str
    right: str
    bound: float | None = None
    distance: object = "abs"
    domain: Domain | None = None
    nullable: bool = False
    longest: float | None = None

    @property
    def dominant(self) -> bool:
        return self.bound == 0

    def dd(self, a: Column, b: Column) -> Column:
        if self.distance == "abs":
            return F.abs(a - b)
        if isinstance(self.distance, Pairs):
            near = F.create_map(*(x for k, vs in self.distance.near(self.bound).items() for x in (F.lit(k), F.array(*map(F.lit, vs)))))
            return F.when(F.array_contains(F.try_element_at(near, a), b) | (a == b), 0.0).otherwise(float("inf"))
        if callable(self.distance):
            return self.distance(a, b)
        at = F.create_map(*(F.lit(x) for kv in self.distance.positions.items() for x in kv))
        return F.abs(F.try_element_at(at, a) - F.try_element_at(at, b))


@dataclass(frozen=True)
class Related:
    """A coarse attribute on the left and a fine one on the right, tied by a hierarchy of any depth.

    fine_domain: the values the right side can hold. coarse_domain: the nodes the left side can hold, if they are not all at one level; by default the
    parents of leaves where the tree has two levels, and every inner node where it has more.
    """

    coarse: str
    fine: str
    left: str
    right: str
    hierarchy: Hierarchy
    fine_domain: tuple | None = None
    nullable: bool = False
    coarse_domain: tuple | None = None

    def above(self) -> dict[str, list[str]]:
        """For each fine value, the nodes above it that the coarse side can hold (itself, where it can)."""
        h = self.hierarchy
        held = set(self.coarse_domain) if self.coarse_domain else set(h.children)
        return {x: [n for n in h.path(x) if n in held] for x in (self.fine_domain or h.leaf_list)}

    def parents(self) -> set[str]:
        return {n for ns in self.above().values() for n in ns}

    def flat(self) -> bool:
        """Whether each fine value has one such node at most, so that it names the block."""
        return all(len(ns) <= 1 for ns in self.above().values())


@dataclass(frozen=True)
class JoinSpec:
    """left_key, right_key; key_map turns the right key into the left's representation (compatible keys; a function of a column, or a KeyTable), None: incompatible keys."""

    left_key: str
    right_key: str
    key_map: Callable[[Column], Column] | KeyTable | None = None
    common: tuple[Common, ...] = ()
    related: tuple[Related, ...] = ()
    left_private: tuple[str, ...] = ()
    right_private: tuple[str, ...] = ()
    private_nullable: bool = False
    private_domains: dict = field(default_factory=dict)

    @property
    def compatible(self) -> bool:
        return self.key_map is not None

    def with_left_key(self, right: DataFrame, key: str, name: str) -> DataFrame:
        """The right relation with its key in the left's representation as a new column."""
        return self.key_map.attach(right, key, name) if isinstance(self.key_map, KeyTable) else right.withColumn(name, self.key_map(F.col(key)))

    def shared(self) -> list:
        return [*self.common, *self.related]

    def attribute(self, name: str):
        for a in self.common:
            if a.name == name:
                return a
        for r in self.related:
            if name in (r.coarse, r.fine):
                return r
        return None

    def validate(self, left: DataFrame, right: DataFrame) -> None:
        want_l = [self.left_key, *(a.left for a in self.shared()), *self.left_private]
        want_r = [self.right_key, *(a.right for a in self.shared()), *self.right_private]
        for names, df in ((want_l, left), (want_r, right)):
            missing = [n for n in names if n not in df.columns]
            if missing:
                raise ValueError(f"columns not in the relation: {missing}")


@dataclass
class KnowledgeBase:
    """Bounds and gaps by attribute and hierarchies by name, kept apart from any one join; saved as JSON in a shared folder."""

    bounds: dict[str, float] = field(default_factory=dict)
    paths: dict[str, tuple] = field(default_factory=dict)
    hierarchies: dict[str, list] = field(default_factory=dict)

    def apply(self, spec: JoinSpec) -> JoinSpec:
        """spec with the bounds, the ordered domains and the hierarchies (by coarse attribute) that are stored here."""
        def common(a: Common) -> Common:
            path = self.paths.get(a.name)
            distance = a.distance if path is None else Path(tuple(path[0]), tuple(path[1]))
            return replace(a, bound=self.bounds.get(a.name, a.bound), distance=distance)

        related = tuple(replace(r, hierarchy=Hierarchy(list(map(tuple, self.hierarchies[r.coarse])))) if r.coarse in self.hierarchies else r for r in spec.related)
        return replace(spec, common=tuple(map(common, spec.common)), related=related)

    def save(self, spark, path: str) -> None:
        text = json.dumps({"bounds": self.bounds, "paths": self.paths, "hierarchies": self.hierarchies}, sort_keys=True)
        spark.createDataFrame([(text,)], "value string").coalesce(1).write.mode("overwrite").text(path)

    @classmethod
    def load(cls, spark, path: str) -> KnowledgeBase:
        d = json.loads(spark.read.text(path).first()[0])
        return cls(d["bounds"], {k: tuple(map(tuple, v)) for k, v in d["paths"].items()}, {k: [tuple(e) for e in v] for k, v in d["hierarchies"].items()})
