"""Language identification: sparse multinomial logistic regression on TF-IDF character n-grams.

Words that hold a digit (numbers, keys, addresses) tell nothing of a language and are left out. What remains, lower-cased, gives
code-point n-grams of orders ORDERS, hashed into DIMS slots; sublinear term frequency times inverse document frequency,
L2-normalised. Document frequencies are summed over all training documents. Weights are fitted on a bounded sample (FIT_DOCS
documents, the same number at most from each language, chosen by a stable hash) with follow-the-regularised-leader and
elastic-net penalties, then a temperature is fitted on a fifth of the sample.

As a filter (keep_recognised) a text stays if its language is one of those wanted, its calibrated probability is at least
LEAST_SCORE, and it is typical of that language: a classifier of known languages is sure of unknown ones too, so the mean
log-probability of a text's letter trigrams in the predicted language, standardised for its length, is ranked among the
calibration texts. Texts whose rank has a conformal p-value below RARE go; of texts like the training rows at most that share.

Defined cases: a null text, or one without any letter, gives "und" with score 0; letters in words with digits only leave every
language equally likely; without training rows every prediction is "und" with score 0; with one language only that language is
predicted; texts of any length are read whole; ties go to the first language in order; repeated rows each keep a result; only
id, text and language columns are read, and the filter returns the columns it was given, whatever their names.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mergewise.llm.common import binary, bounded_batches, release, sum_arrays, text_slices

DIMS = 1 << 15
#: Slots as the sample sends them to the driver.
_SLOT = np.uint16
ORDERS = (1, 2, 3)
#: Bound on the documents that the weights are fitted on.
FIT_DOCS = 3000
#: Bytes of text taken at a time (their code points and n-gram slots are held at once).
SLICE = 1 << 19
#: Least calibrated probability of the predicted language, and share of texts like the training rows that may be given up as untypical.
LEAST_SCORE = 0.5
RARE = 0.002
_WITH_DIGIT = r"[^\s]*\d[^\s]*"
#: Which code points are letters; the last place stands for those beyond the basic plane.
_LETTERS = np.array([chr(i).isalpha() for i in range(1 << 16)] + [True], bool)
_SEEDS = np.array([0x9E3779B1, 0x85EBCA6B, 0xC2B2AE35, 0x27D4EB2F], np.uint32)


def plain(texts: pa.Array) -> list[str]:
    """Texts in lower case without the words that hold a digit."""
    return pc.utf8_lower(pc.replace_substring_regex(pc.fill_null(texts, ""), _WITH_DIGIT, " ")).to_pylist()


def gram_counts(lowered: list[str]):
    """For each text the used slots, their counts, and the slots of its trigrams of letters one by one."""
    ends = np.cumsum([len(t) for t in lowered])
    cp = np.frombuffer("".join(lowered).encode("utf-32-le", "surrogatepass"), np.uint32)
    slots = []
    for order in ORDERS:
        n = len(cp) - order + 1
        acc = np.full(max(n, 0), np.uint32(order), np.uint32)
        for j in range(order if n > 0 else 0):
            acc = (acc ^ cp[j : n + j]) * _SEEDS[j]
            acc ^= acc >> np.uint32(15)
        slots.append((acc & np.uint32(DIMS - 1)).astype(np.int32))
    letter = _LETTERS[np.minimum(cp, 1 << 16)]
    whole = letter[:-2] & letter[1:-1] & letter[2:]
    start = 0
    for end in ends:
        parts = [s[start : max(start, end - order + 1)] for order, s in zip(ORDERS, slots)]
        count = np.bincount(np.concatenate(parts), minlength=DIMS)
        used = np.flatnonzero(count)
        yield used, count[used], parts[-1][whole[start : start + len(parts[-1])]]
        start = end


def _wide(slots) -> np.ndarray:
    return np.frombuffer(slots, _SLOT).astype(np.int32)


def features(used: np.ndarray, count: np.ndarray, idf: np.ndarray) -> np.ndarray:
    x = (1.0 + np.log(count)) * idf[used]
    return x / max(1e-12, float(np.sqrt(x @ x)))


def document_frequencies(df: DataFrame, text: str) -> np.ndarray:
    """Documents that use each slot, and in the last place the number of documents."""

    def count(batches):
        out = np.zeros(DIMS + 1, np.int64)
        for b in text_slices(batches, text, SLICE):
            for used, _, _ in gram_counts(plain(b.column(text))):
                out[used] += 1
                out[DIMS] += 1
        return out

    return sum_arrays(df.select(text), count, DIMS + 1)


def fit_ftrl(rows: list[tuple[np.ndarray, np.ndarray]], labels: np.ndarray, n_classes: int, epochs: int = 3, alpha: float = 0.5, beta: float = 1.0, l1: float = 0.01, l2: float = 0.01, seed: int = 7) -> np.ndarray:
    """Weights (DIMS + bias, classes) by follow-the-regularised-leader with per-coordinate rates; l1 keeps them sparse."""
    z = np.zeros((DIMS + 1, n_classes))
    n = np.zeros((DIMS + 1, n_classes))

    def weights(at):
        za, na = z[at], n[at]
        w = -(za - np.sign(za) * l1) / ((beta + np.sqrt(na)) / alpha + l2)
        return np.where(np.abs(za) <= l1, 0.0, w), na

    rng = np.random.default_rng(seed)
    for _ in range(epochs):
        for i in rng.permutation(len(rows)):
            at, x = np.append(rows[i][0], DIMS), np.append(rows[i][1], 1.0)
            w, na = weights(at)
            s = x @ w
            p = np.exp(s - s.max())
            p /= p.sum()
            p[labels[i]] -= 1.0
            g = x[:, None] * p
            z[at] += g - (np.sqrt(na + g * g) - np.sqrt(na)) / alpha * w
            n[at] += g * g
    return weights(np.arange(DIMS + 1))[0]


def fit_temperature(scores: np.ndarray, labels: np.ndarray) -> float:
    """The temperature of least negative log-likelihood, by golden-section search on its logarithm."""

    def loss(log_t):
        s = scores / np.exp(log_t)
        s = s - s.max(axis=1, keepdims=True)
        return float((np.log(np.exp(s).sum(axis=1)) - s[np.arange(len(s)), labels]).mean())

    if not len(scores):
        return 1.0
    lo, hi, g = -3.0, 3.0, (5**0.5 - 1) / 2
    for _ in range(40):
        a, b = hi - g * (hi - lo), lo + g * (hi - lo)
        lo, hi = (lo, b) if loss(a) < loss(b) else (a, hi)
    return float(np.exp((lo + hi) / 2))


def typical(tri: list[np.ndarray], labels: np.ndarray, fit: np.ndarray, right: np.ndarray, n_classes: int) -> dict:
    """What trigrams of each language look like: log-probabilities by slot from the fit rows; mean, spread within and between texts, and the deviations of
    the other rows whose language was predicted right (a wrong label would make anything typical)."""
    total = np.zeros((n_classes, DIMS))
    for t, y, f in zip(tri, labels, fit):
        if f:
            total[y] += np.bincount(t, minlength=DIMS)
    logp = np.log((total + 0.5) / (total.sum(axis=1, keepdims=True) + 0.5 * DIMS))
    rest = [(logp[y][t], y) for t, y, f, ok in zip(tri, labels, fit, right) if not f and ok and len(t)]
    mean, within, between = np.zeros(n_classes), np.ones(n_classes), np.ones(n_classes)
    for k in range(n_classes):
        mine = [v for v, y in rest if y == k]
        if mine:
            each = np.array([v.mean() for v in mine])
            mean[k], within[k] = np.median(each), np.concatenate(mine).var() + 1e-9
            between[k] = max(np.median(np.abs(each - mean[k])) * 1.4826, 1e-3) ** 2
    model = {"logp": logp.astype(np.float32), "mean": mean, "within": within, "between": between}
    return model | {"seen": np.sort([deviation(model, v, y) for v, y in rest])}


def deviation(m: dict, values: np.ndarray, lang: int) -> float:
    """How far a text's mean trigram log-probability lies below its language's, in standard deviations for its length."""
    return float((m["mean"][lang] - values.mean()) / np.sqrt(m["between"][lang] + m["within"][lang] / len(values)))


def is_rare(m: dict, tri: np.ndarray, lang: int, rare: float) -> bool:
    """Whether the conformal p-value of a text of this language is below rare. Texts without trigrams of letters, and models with too few calibration texts, give no evidence."""
    seen = m["seen"]
    if not len(tri) or 1 / (len(seen) + 1) >= rare:
        return False
    as_far = len(seen) - np.searchsorted(seen, deviation(m, m["logp"][lang][tri], lang), side="left")
    return (1 + as_far) / (len(seen) + 1) < rare


def train(df: DataFrame, id_col: str, text_col: str, lang_col: str, fit_docs: int = FIT_DOCS) -> dict:
    """Model from the rows of df with a language: document frequencies over all of them, weights from a bounded sample."""
    bounded_batches(df.sparkSession)
    rows = df.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"), F.col(lang_col).alias("_lang")).where("_lang is not null and _text is not null")
    counts = {r["_lang"]: r["count"] for r in rows.groupBy("_lang").count().collect()}
    langs = sorted(counts)
    if not langs:
        return {"langs": []}
    df_counts = document_frequencies(rows, "_text")
    idf = np.log((1.0 + df_counts[DIMS]) / (1.0 + df_counts[:DIMS])) + 1.0
    each = max(1, fit_docs // len(langs))
    rate = F.element_at(F.create_map(*(F.lit(x) for k in langs for x in (k, min(1.0, each / counts[k])))), F.col("_lang"))
    picked = rows.where(F.shiftrightunsigned(F.xxhash64("_id", "_text"), 11) < rate * float(1 << 53)).drop("_id")

    def sparse(batches):
        for b in text_slices(batches, "_text", SLICE):
            got = list(gram_counts(plain(b.column("_text"))))
            yield pa.RecordBatch.from_arrays([b.column("_lang"), *(binary([g[i].astype(t) for g in got]) for i, t in enumerate((_SLOT, np.int32, _SLOT)))], names=["lang", "used", "count", "tri"])

    # the order of collection must not matter
    sample = sorted(picked.mapInArrow(sparse, "lang string, used binary, count binary, tri binary").orderBy(F.xxhash64("used", "count"), "used").limit(2 * fit_docs).collect(), key=lambda r: (_wide(r["used"]).tobytes(), bytes(r["count"]), r["lang"]))
    y = np.array([langs.index(r["lang"]) for r in sample])
    xs = []
    for r in sample:
        used = _wide(r["used"])
        xs.append((used, features(used, np.frombuffer(r["count"], np.int32), idf)))
    keep = np.array([i % 5 != 4 for i in range(len(xs))], bool)
    w = fit_ftrl([x for x, k in zip(xs, keep) if k], y[keep], len(langs))
    rest = [i for i in range(len(xs)) if not keep[i]]
    scores = np.array([x @ w[u] + w[DIMS] for u, x in (xs[i] for i in rest)]).reshape(len(rest), len(langs))
    right = keep.copy()
    right[rest] = scores.argmax(axis=1) == y[rest] if rest else False
    known = typical([np.frombuffer(r["tri"], _SLOT) for r in sample], y, keep, right, len(langs))
    del sample, xs
    release(df.sparkSession)
    return {"langs": langs, "idf": idf.astype(np.float32), "w": w.astype(np.float32), "temperature": fit_temperature(scores, y[rest]), "typical": known}


def _judge(texts: pa.Array, m: dict):
    """For each text the place of its language (None: undetermined), its probability and its trigrams of letters."""
    lettered = pc.fill_null(pc.match_substring_regex(texts, r"\p{L}"), False).to_pylist()
    lowered = plain(texts)
    for has, left, (used, count, tri) in zip(lettered, lowered, gram_counts(lowered)):
        if not has or not m["langs"]:
            yield None, 0.0, tri
            continue
        told = len(tri) or any(map(str.isalpha, left))
        s = (features(used, count, m["idf"]) @ m["w"][used] + m["w"][DIMS]) / m["temperature"] if told else np.zeros(len(m["langs"]))
        p = np.exp(s - s.max())
        best = int(p.argmax())
        yield best, float(p[best] / p.sum()), tri


def predict(df: DataFrame, id_col: str, text_col: str, model: dict, keep: tuple[str, ...] = ()) -> DataFrame:
    """id, the keep columns, lang_pred and score of every row of df."""
    spark = df.sparkSession
    bounded_batches(spark)
    sent = spark.sparkContext.broadcast(model)  # its size is fixed: DIMS times the languages
    cols = [F.col(id_col), *(F.col(k) for k in keep), F.col(text_col).alias("_text")]

    def run(batches):
        m = sent.value
        for b in text_slices(batches, "_text", SLICE):
            pred, score = [], []
            for lang, p, _ in _judge(b.column("_text"), m):
                pred.append("und" if lang is None else m["langs"][lang])
                score.append(p)
            yield pa.RecordBatch.from_arrays([*(b.column(i) for i in range(b.num_columns - 1)), pa.array(pred, pa.string()), pa.array(score, pa.float64())], names=[*b.schema.names[:-1], "lang_pred", "score"])

    src = df.select(*cols)
    kind = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in src.schema.fields[:-1]), "lang_pred string", "score double"])
    return src.mapInArrow(run, kind)


def keep_recognised(df: DataFrame, text_col: str, model: dict, least_score: float = LEAST_SCORE, rare: float = RARE, wanted: tuple[str, ...] | None = None) -> DataFrame:
    """df without the rows whose language is undetermined, unwanted (wanted: all learned languages if None), unsure, or whose text is untypical of it; all columns stay."""
    bounded_batches(df.sparkSession)
    sent = df.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        m = sent.value
        for b in text_slices(batches, text_col, SLICE):
            keep = [
                lang is not None and p >= least_score and (wanted is None or m["langs"][lang] in wanted) and not is_rare(m["typical"], tri, lang, rare)
                for lang, p, tri in _judge(b.column(text_col), m)
            ]
            yield b.filter(pa.array(keep, pa.bool_()))

    return df.mapInArrow(run, df.schema)
