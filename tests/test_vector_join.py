"""Vectors within a distance: brute force on odd vectors, and no pair of rows is formed to be dropped."""

import numpy as np
import pytest

from mergewise.operators import vector_join as vj
from mergewise.queries.all import QUERIES, SQL
from tests.test_classes import made_by_joins

SF = "/root/testdata/sf0.001"


def brute(left, right, distance):
    out = set()
    for a, x in left:
        for b, y in right:
            if x is None or y is None or len(x) != len(y) or None in x or None in y or not np.isfinite([*x, *y]).all():
                continue
            total = 0.0
            for p, q in zip(x, y):
                total += (p - q) * (p - q)
            if total**0.5 <= distance:
                out.add((a, b, total**0.5))
    return out


@pytest.mark.parametrize("rows", [1, 7, 1024])
def test_odd_vectors_equal_brute_force(spark, monkeypatch, rows):
    """Spread, crowded, huge, empty, ragged and broken vectors, in blocks of few rows and of all."""
    monkeypatch.setattr(vj, "BLOCK_ROWS", rows)
    rng = np.random.default_rng(4)
    some = [*rng.standard_normal((30, 3)), *(100 * rng.standard_normal((20, 3))), *(1e12 + rng.integers(0, 3, (12, 3)) / 1024), *np.zeros((6, 3)), [0.6, 0.8, 0.0], [1.0, -1.0, 0.0], *rng.standard_normal((6, 2))]
    vecs = [[float(x) for x in v] for v in some] + [[], [], None, [None, 1.0, 2.0], [float("nan"), 0.0, 0.0], [float("inf"), 0.0, 0.0], [float("inf"), 0.0, 0.0]]
    left, right = list(enumerate(vecs)), [(1000 + i, v) for i, v in enumerate(reversed(vecs))]
    frame = lambda rows, k, v: spark.createDataFrame(rows, f"{k} long, {v} array<double>")
    for distance in (0.0, 1.0, 50.0):
        got = vj.vector_join(frame(left, "a", "x"), frame(right, "b", "y"), "x", "y", distance).collect()
        assert {(r["a"], r["b"], r["distance"]) for r in got} == brute(left, right, distance) and len(got) == len({(r["a"], r["b"]) for r in got})
        assert all(r["x"] == vecs[r["a"]] and r["y"] == dict(right)[r["b"]] for r in got)


def test_empty_side(spark):
    left, right = spark.createDataFrame([], "a long, x array<float>"), spark.createDataFrame([(1, [1.0])], "b long, y array<float>")
    out = vj.vector_join(left, right, "x", "y", 1.0, vectors=False)
    assert out.columns == ["a", "b", "distance"] and not out.count()


def test_product_decides_in_single_or_double_precision():
    """Large common offsets leave too little of single precision; pairs at the very distance belong."""
    rng = np.random.default_rng(1)
    for offset in (0.0, 1e3, 1e9, 1e200):
        x, y = rng.integers(0, 4, (40, 5)) / 4 + offset, rng.integers(0, 4, (50, 5)) / 4 + offset
        got = {(p, q) for i, j, _ in vj.near_pairs(x, y, 1.0) for p, q in zip(i.tolist(), j.tolist())}
        assert got == {(p, q) for p in range(40) for q in range(50) if np.sqrt(((x[p] - y[q]) ** 2).sum()) <= 1.0}


def test_query_forms_no_pairs_to_drop(spark):
    n, most = made_by_joins(QUERIES["nj_embeddings"](spark, SF))
    assert most <= spark.read.parquet(f"{SF}/embeddings.parquet").count()


def test_query_equals_sql(spark):
    import duckdb

    con = duckdb.connect()
    con.execute("CREATE VIEW embeddings AS SELECT * FROM '/root/testdata/sf0.1/embeddings.parquet'")
    assert sorted(map(tuple, QUERIES["nj_embeddings"](spark, "/root/testdata/sf0.1").collect())) == sorted(con.execute(SQL["nj_embeddings"]).fetchall()) != []
