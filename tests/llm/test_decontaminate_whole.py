"""The latent space is fitted on every text, and its passage products equal the plain definition."""

import numpy as np
import pyarrow as pa

from mergewise.llm import decontaminate as dc


def test_gram_product_equals_definition():
    rng = np.random.default_rng(3)
    off = np.cumsum([0, 5, 0, 16, 17, 33, 100, 1])
    ids = rng.integers(-1, 12, off[-1])
    idf, basis = rng.uniform(0.1, 2, 12), rng.standard_normal((12, 4))
    rows = []
    for a, b in zip(off[:-1], off[1:]):
        for s in range(a, max(b - 16, a + 1), 16) if b > a else ():
            w = ids[s : min(s + 32, b)]
            x = np.bincount(w[w >= 0], minlength=12) * idf
            rows.append(x / max(np.sqrt(x @ x), 1e-12))
    x = np.array(rows)
    assert np.allclose(dc.gram_product(ids, off, idf, basis), x.T @ (x @ basis), atol=1e-4)


def test_every_text_is_fitted_on(spark, monkeypatch):
    """Document frequencies, basis and company are sums over all texts, however few FIT_DOCS are."""
    monkeypatch.setattr(dc, "FIT_DOCS", 3)
    rng = np.random.default_rng(5)
    words = np.array([f"w{i}" for i in range(60)])
    texts = [" ".join(rng.choice(words, 80)) for _ in range(30)]
    df = spark.createDataFrame([(t,) for t in texts], "text string").repartition(3)
    seen = []
    real = dc.sum_arrays
    monkeypatch.setattr(dc, "sum_arrays", lambda d, *a: seen.append(d.count()) or real(d, *a))
    dc._item_model([(1, texts[0])], None, df, "text")
    assert seen == [30, 30, 30]


def test_texts_are_taken_apart_once(spark, monkeypatch):
    """All sums and the search read staged word numbers, never the texts again; the numbers are those of the texts."""
    texts = ["a b c x", None, "", " \t", "x y C a", "b " * 50_000]
    df = spark.createDataFrame(list(enumerate(texts)), "id long, text string").coalesce(1)
    read = []
    real = dc.sum_arrays
    monkeypatch.setattr(dc, "sum_arrays", lambda d, *a: read.append(d.columns) or real(d, *a))
    model, coded = dc._item_model([(1, "a b c")], None, df, "text", ("id",))
    assert read == [["_ids"]] * 3 and coded.columns == ["id", "_ids"]
    voc = model["vocab"]
    want = {}
    for i, t in enumerate(texts):
        ids, _ = dc._ids(pa.array([t], pa.string()), voc, len(voc) + np.arange(dc.SLOTS))
        want[i] = ids.tolist()
    got = {}
    for batch in [coded.toArrow().combine_chunks().to_batches()[0].slice(1), coded.toArrow().combine_chunks().to_batches()[0].slice(0, 1)]:
        for b, ids, off in dc.coded_slices([batch]):
            got |= {i: ids[x:y].tolist() for i, x, y in zip(b.column("id").to_pylist(), off[:-1], off[1:])}
    assert got == want


def test_grouped_sums_equal_plain_sums():
    rng = np.random.default_rng(8)
    for sizes in ([1], [3, 1, 2], [1, 100, 32, 33, 5000, 2], [40] * 70):
        table, pick, head = rng.standard_normal((9, 4)), rng.integers(0, 9, sum(sizes)), np.cumsum([0, *sizes[:-1]])
        assert np.allclose(dc.grouped_sums(table, pick, head), [table[pick[a : a + n]].sum(axis=0) for a, n in zip(head, sizes)])
    assert dc.grouped_sums(np.ones((2, 3)), np.zeros(0, np.int64), np.zeros(0, np.int64)).shape == (0, 3)


def test_company_equals_definition(monkeypatch):
    """The sum of the unit vectors of each word's neighbours, however the words are cut into spans."""
    rng = np.random.default_rng(2)
    off = np.cumsum([0, 1, 0, 30, 2, 57])
    ids, into = rng.integers(-1, 6, off[-1]), rng.integers(0, 5, off[-1])
    weight = rng.standard_normal((6, 3)).astype(np.float32)
    want = np.zeros((5, 4))
    for a, b in zip(off[:-1], off[1:]):
        for p in range(a, b):
            s = sum((weight[ids[q]] for q in range(max(a, p - 2), min(b, p + 3)) if q != p and ids[q] >= 0), np.zeros(3))
            if np.abs(s).sum() > 0:
                want[into[p]] += [*(s / np.linalg.norm(s)), 1]
    for rows, span in ((1 << 13, 1 << 16), (3, 7)):
        monkeypatch.setattr(dc, "COMPANY_ROWS", rows)
        monkeypatch.setattr(dc, "COMPANY_WORDS", span)
        got = np.zeros((5, 4), np.float32)
        dc.company(ids, off, weight, into, got)
        assert np.allclose(got, want, atol=1e-4)
