"""A fluent way to state, rewrite, explain and run a selection over an entity join."""

from __future__ import annotations

from pyspark.sql import DataFrame
from mergewise.operators import entity_join as ej
from mergewise.operators import measures as ms
from mergewise.plans.rewrite import ALL_RULES, Localized, localize
from mergewise.plans.spec import JoinSpec, KnowledgeBase


class EntityQuery:
    """EntityQuery(kb).join(left, right, spec).where(*preds).localize().run()"""

    def __init__(self, kb: KnowledgeBase | None = None):
        self.kb = kb
        self.preds: list = []
        self.plan: Localized | None = None
        self.alpha: float | None = None
        self.kernel = "gate"
        self.salts = 1

    def join(self, left: DataFrame, right: DataFrame, spec: JoinSpec, alpha: float | None = None, kernel: str = "gate") -> EntityQuery:
        self.left, self.right, self.spec = left, right, self.kb.apply(spec) if self.kb else spec
        self.alpha, self.kernel = alpha, kernel
        return self

    def where(self, *preds) -> EntityQuery:
        self.preds += preds
        return self

    def localize(self, rules=ALL_RULES) -> EntityQuery:
        self.plan = localize(self.preds, self.spec, frozenset(rules))
        return self

    def shipped(self) -> DataFrame:
        """(site, row_count, byte_count) of what leaves each site."""
        return ms.shipped(*ej.sites(self.left, self.right, self.spec, self.plan))

    def guard(self, most_pairs: int) -> EntityQuery:
        """Raise if blocking would compare more pairs than that: two small counts, before any pair is formed."""
        l, r = ej.sites(self.left, self.right, self.spec, self.plan)  # noqa: E741
        n = ms.estimated_pairs(l, r, self.spec)
        if n > most_pairs:
            raise ValueError(f"{n} candidate pairs; tighten a bound, add a dominant attribute or raise the limit of {most_pairs}")
        return self

    def spread(self, most_pairs: int) -> EntityQuery:
        """Let several tasks share each block if the largest block holds more pairs than that."""
        l, r = ej.sites(self.left, self.right, self.spec, self.plan)  # noqa: E741
        self.salts = max(1, -(-ms.estimated_pairs(l, r, self.spec, largest=True) // most_pairs))
        return self

    def shipping(self) -> ms.Shipping:
        """The cheapest way to bring the two localized relations together, from measured statistics."""
        return ms.shipping_plan(self.left, self.right, self.spec, self.plan)

    def views(self, left: str, right: str, result: str) -> DataFrame:
        """Temporary views of both localized relations and of the answers, for SQL."""
        l, r = ej.sites(self.left, self.right, self.spec, self.plan)  # noqa: E741
        out = self.run()
        for df, name in ((l, left), (r, right), (out, result)):
            df.createOrReplaceTempView(name)
        return out

    def explain(self) -> str:
        """One line for each step of the rewriting, then what stays above the join."""
        plan = self.plan or Localized(residual=list(self.preds))
        return "\n".join([*plan.trace, "above the join: " + (" and ".join(f"[{p}]" for p in plan.residual) or "nothing")])

    def run(self, min_poss: float | None = None) -> DataFrame:
        """Matched pairs with poss; partial values are built by entity_join.integrate."""
        strict = not any(a.nullable for a in self.spec.shared()) and not self.spec.private_nullable
        above = self.plan.residual if self.plan and strict else self.preds
        return ej.possible_select(ej.match(self.left, self.right, self.spec, self.alpha, self.kernel, self.plan, salts=self.salts), above, self.spec, min_poss)
