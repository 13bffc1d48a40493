"""Quality classification by a generalised additive model with pairwise interactions.

Each text gives fixed numeric features. Cyclic boosting visits the features in turn and adds a shallow tree's step
function to that feature's lookup table; then the pairs with the largest residual gain get two-way tables in the same
way. A score is the logistic of the summed table entries, so scoring is binning and additions on whole columns.
Fitted on at most FIT_ROWS labelled rows, chosen by a stable hash; everything else covers all rows.

Defined cases: null texts count as empty and are scored too; several labels of one id are averaged (0.5 or more is 1);
without labels the score is 0.5; with labels of one class only it is that class's smoothed rate; repeated rows each keep a score.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mergewise.llm.common import binary, bounded_batches, stage, text_slices, words_of

FIT_ROWS = 20_000
FEATURES = (
    "log_bytes", "log_words", "mean_word", "long_words", "upper", "digit", "symbol", "sentence_punct", "bang", "bar",
    "newline", "non_ascii", "space", "distinct_words", "repeat_words", "repeat_lines", "words_per_line", "symbol_words",
)
_CLASS = np.zeros(256, np.uint8)
for _i, _set in enumerate((b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b"#$%&*+=<>@^_~`/\\{}[]", b".,;:?", b"!", b"|", b"\n", bytes(range(128, 256)), b" \t"), 1):
    _CLASS[list(_set)] = _i


def text_features(texts: pa.Array) -> np.ndarray:
    """A row of FEATURES for each text, from class counts, word and line statistics of whole texts."""
    texts = pc.fill_null(texts, "")
    n = len(texts)
    size = np.asarray(pc.binary_length(texts), np.int64)
    raw = np.frombuffer(b"".join(x.as_buffer() for x in texts), np.uint8) if size.sum() else np.zeros(0, np.uint8)
    doc = np.repeat(np.arange(n), size)
    counts = np.bincount(doc * 10 + _CLASS[raw], minlength=n * 10).reshape(n, 10).astype(float)
    flat, off = words_of(texts)
    words = np.diff(off)
    wlen = np.asarray(pc.binary_length(flat), np.int64)
    wdoc = np.repeat(np.arange(n), words)
    codes = np.asarray(flat.dictionary_encode().indices, np.int64)
    many = int(codes.max(initial=0)) + 1
    once, times = np.unique(wdoc * many + codes, return_counts=True)
    distinct = np.bincount(once // many, minlength=n)
    top = np.zeros(n)
    np.maximum.at(top, once // many, times)
    odd = np.asarray(pc.match_substring_regex(flat, r"[#$%&*!|]"), bool)
    lines = pc.split_pattern(texts, "\n")
    lcodes = np.asarray(lines.flatten().dictionary_encode().indices, np.int64)
    nlines = np.diff(np.asarray(lines.offsets, np.int64))
    ldoc = np.repeat(np.arange(n), nlines)
    lmany = int(lcodes.max(initial=0)) + 1
    ldistinct = np.bincount(np.unique(ldoc * lmany + lcodes) // lmany, minlength=n)
    b, w = np.maximum(size, 1.0), np.maximum(words, 1.0)
    cols = [
        np.log1p(size), np.log1p(words), np.bincount(wdoc, wlen, n) / w, np.bincount(wdoc, wlen > 12, n) / w,
        *(counts[:, i] / b for i in range(1, 10)),
        distinct / w, top / w, 1 - ldistinct / np.maximum(nlines, 1), words / np.maximum(nlines, 1), np.bincount(wdoc, odd, n) / w,
    ]
    return np.stack(cols, axis=1).astype(np.float32)


def _steps(g: np.ndarray, h: np.ndarray, leaves: int, lam: float = 1.0) -> np.ndarray:
    """A step function over ordered bins: greedy splits of the bins where squared gradient over curvature gains most."""
    cg, ch = np.concatenate([[0], np.cumsum(g)]), np.concatenate([[0], np.cumsum(h)])
    cuts = [0, len(g)]
    gain = lambda a, b: (cg[b] - cg[a]) ** 2 / (ch[b] - ch[a] + lam)
    for _ in range(leaves - 1):
        best = (1e-9, None)
        for a, b in zip(cuts, cuts[1:]):
            mid = np.arange(a + 1, b)
            if len(mid):
                v = gain(a, mid) + gain(mid, b) - gain(a, b)
                best = max(best, (float(v.max()), int(mid[v.argmax()])), key=lambda x: x[0])
        if best[1] is None:
            break
        cuts = sorted([*cuts, best[1]])
    out = np.zeros(len(g))
    for a, b in zip(cuts, cuts[1:]):
        out[a:b] = (cg[b] - cg[a]) / (ch[b] - ch[a] + lam)
    return out


def fit(x: np.ndarray, y: np.ndarray, rounds: int = 120, rate: float = 0.15, bins: int = 32, pair_bins: int = 8, n_pairs: int = 6, pair_rounds: int = 40) -> dict:
    """Bin edges, one table for each feature, and tables for the chosen pairs."""
    base = (y.sum() + 1.0) / (len(y) + 2.0)
    model = {"intercept": float(np.log(base / (1 - base))), "edges": [], "pair_edges": [], "tables": [], "pairs": [], "pair_tables": []}
    if len(np.unique(y)) < 2:
        model["edges"] = [np.zeros(0)] * x.shape[1]
        model["pair_edges"] = model["edges"]
        model["tables"] = [np.zeros(1)] * x.shape[1]
        return model
    quantiles = lambda c, k: np.unique(np.quantile(c, np.linspace(0, 1, k + 1)[1:-1]))
    model["edges"] = [quantiles(x[:, j], bins) for j in range(x.shape[1])]
    model["pair_edges"] = [quantiles(x[:, j], pair_bins) for j in range(x.shape[1])]
    at = [np.searchsorted(e, x[:, j], side="right") for j, e in enumerate(model["edges"])]
    small = [np.searchsorted(e, x[:, j], side="right") for j, e in enumerate(model["pair_edges"])]
    tables = [np.zeros(len(e) + 1) for e in model["edges"]]
    f = np.full(len(y), model["intercept"])
    for _ in range(rounds):
        for j, b in enumerate(at):
            p = 1 / (1 + np.exp(-f))
            step = rate * _steps(np.bincount(b, y - p, len(tables[j])), np.bincount(b, p * (1 - p), len(tables[j])), 3)
            tables[j] += step
            f += step[b]
    p = 1 / (1 + np.exp(-f))
    gains = []
    for i in range(x.shape[1]):
        for j in range(i + 1, x.shape[1]):
            k = len(model["pair_edges"][j]) + 1
            cell = small[i] * k + small[j]
            g, h = np.bincount(cell, y - p), np.bincount(cell, p * (1 - p))
            gains.append((float((g * g / (h + 1.0)).sum()), i, j))
    model["pairs"] = [(i, j) for _, i, j in sorted(gains, reverse=True)[:n_pairs]]
    model["pair_tables"] = [np.zeros((len(model["pair_edges"][i]) + 1, len(model["pair_edges"][j]) + 1)) for i, j in model["pairs"]]
    for _ in range(pair_rounds):
        for t, (i, j) in zip(model["pair_tables"], model["pairs"]):
            p = 1 / (1 + np.exp(-f))
            cell = small[i] * t.shape[1] + small[j]
            g, h = (np.bincount(cell, v, t.size).reshape(t.shape) for v in (y - p, p * (1 - p)))
            best, step = -1.0, None
            for cut in range(1, t.shape[0]):  # one split on the first feature, then two leaves of the second on either side
                halves = [_steps(g[s].sum(axis=0), h[s].sum(axis=0), 2) for s in (slice(0, cut), slice(cut, None))]
                score = sum(float((v * g[s].sum(axis=0)).sum()) for v, s in zip(halves, (slice(0, cut), slice(cut, None))))
                if score > best:
                    best, step = score, np.vstack([np.tile(halves[0], (cut, 1)), np.tile(halves[1], (t.shape[0] - cut, 1))])
            if step is not None:
                t += rate * step
                f += rate * step.ravel()[cell]
    model["tables"] = tables
    return model


def score_features(model: dict, x: np.ndarray) -> np.ndarray:
    f = np.full(len(x), model["intercept"])
    for j, (e, t) in enumerate(zip(model["edges"], model["tables"])):
        f += t[np.searchsorted(e, x[:, j], side="right")]
    for (i, j), t in zip(model["pairs"], model["pair_tables"]):
        f += t[np.searchsorted(model["pair_edges"][i], x[:, i], side="right"), np.searchsorted(model["pair_edges"][j], x[:, j], side="right")]
    return 1 / (1 + np.exp(-f))


def feature_table(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """id and the packed features of every row."""

    def run(batches):
        for b in text_slices(batches, "_text"):
            yield pa.RecordBatch.from_arrays([b.column(0), binary(list(text_features(b.column("_text"))))], names=["_id", "features"])

    bounded_batches(df.sparkSession)
    src = df.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"))
    return src.mapInArrow(run, f"_id {src.schema['_id'].dataType.simpleString()}, features binary")


def classify(df: DataFrame, labels: DataFrame, id_col: str, text_col: str, label_col: str, learn, fit_rows: int = FIT_ROWS) -> DataFrame:
    """id and score of every row. learn: a condition on _id that tells which rows' labels may be learnt from."""
    table = stage(feature_table(df, id_col, text_col), "features")
    known = labels.select(F.col(id_col).alias("_id"), F.col(label_col).cast("double").alias("_y")).where(learn & F.col("_y").isNotNull() & F.col("_id").isNotNull()).groupBy("_id").agg((F.avg("_y") >= 0.5).cast("int").alias("y"))
    pairs = table.join(known, "_id").select("features", "y", F.shiftrightunsigned(F.xxhash64("_id", "features"), 11).alias("u"))
    n = pairs.count()
    rows = pairs.where(F.col("u") < float(1 << 53) * min(1.0, fit_rows / max(1, n))).collect()
    rows.sort(key=lambda r: (r["u"], bytes(r["features"]), r["y"]))
    x = np.array([np.frombuffer(r["features"], np.float32) for r in rows], np.float32).reshape(len(rows), len(FEATURES))
    model = fit(x, np.array([r["y"] for r in rows], float)) if rows else None
    sent = df.sparkSession.sparkContext.broadcast(model)  # some thousand table entries

    def run(batches):
        for b in batches:
            xs = np.array([np.frombuffer(v.as_buffer(), np.float32) for v in b.column(1)], np.float32).reshape(b.num_rows, len(FEATURES))
            s = score_features(sent.value, xs) if sent.value else np.full(b.num_rows, 0.5)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(s, pa.float64())], names=[id_col, "score"])

    return table.mapInArrow(run, f"`{id_col}` {table.schema['_id'].dataType.simpleString()}, score double")
