"""Mixes whose length classes cannot keep their shares still have a minimum, with large multipliers."""

import numpy as np
import pyarrow as pa

from mergewise.llm import mixing


class Sources:
    """Sources in memory, in place of a DataFrame."""

    def __init__(self, tokens, goal):
        self.batch = pa.record_batch({"tokens": tokens.astype(int).tolist(), "goal": goal})

    def select(self, *_):
        return self


def test_dual_has_a_minimum_whatever_the_margins(monkeypatch):
    monkeypatch.setattr(mixing, "sum_arrays", lambda df, part, *_: part([df.batch]))
    rng = np.random.default_rng(0)
    for _ in range(60):
        shape = (rng.integers(1, 30), mixing.CLASSES)
        tokens = np.round(rng.lognormal(5, 2.5, shape) * (rng.random(shape) < rng.uniform(0.05, 1)))
        sizes = tokens.sum(axis=1)
        if not sizes.any():
            continue
        goal = mixing.capped_shares(sizes, np.array([(3.0, 1.0, 2.0)[i % 3] for i in range(len(sizes))]), 1.5 * sizes.sum(), 2.0)
        mu = mixing.balance(Sources(tokens, goal), tokens.sum(axis=0) * goal.sum() / sizes.sum(), 2.0)
        rate = np.exp(np.minimum(mixing.source_multipliers(tokens, goal, mu, 2.0)[:, None] + mu, np.log(2.0)))
        assert np.allclose((tokens * rate).sum(axis=1), goal, rtol=1e-9, atol=1e-9)


def test_one_source_holds_the_longest_texts(spark):
    """Its target is far below its share, so the longest class misses its goal by most of its words; sources still get their targets."""
    rows = [(i, f"s{i % 12:02d}", "w " * (100 + 7 * i)) for i in range(120)] + [(1000, None, "v " * 40_000)]
    out = mixing.mix_sources(spark.createDataFrame(rows, "id long, source string, text string"), "id", "source", "text").collect()
    by = {}
    for r in out:
        by.setdefault(r["source"], []).append(r)
        assert 0 <= r["taken"] <= 2 * r["size"]
    assert len(out) == len(rows) and all(abs(sum(x["taken"] for x in v) - v[0]["target"]) <= 1 for v in by.values())
