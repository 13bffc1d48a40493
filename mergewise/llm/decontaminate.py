"""Benchmark decontamination by latent semantic retrieval.

Words of the benchmark span the latent space: document frequencies are counted over all documents, and a randomised SVD of TF-IDF passages (the
benchmark's and the whole corpus's; products are summed over tasks) gives a whitened latent basis. Other words of the corpus enter it by
their company: words are hashed to SLOTS, the latent vectors of their neighbours in the whole corpus are summed (less the mean of all words), and a slot whose sum points where that
of a benchmark word points (cosine SYNONYM or more, after SEEN occurrences) stands for that word from then on, in retrieval and in the
checks. Texts are taken apart once: their words' numbers (in the benchmark's vocabulary, or
slots) are staged, and all further passes read those. Every passage of every whole document (WINDOW words, half overlapping) is
projected and compared by cosine with the item passages, in blocks of items. Candidates are then checked on words: the longest common
subsequence of the item with the region around the passage, and the share of the item's answer words (its answer, or else its rarest
words) in that region; so paraphrases that keep the order and the telling words are found and look-alikes are not. Items longer than
a window are also judged passage by passage, more strictly and each by its own rarest words, so that a long quote counts whatever
the item's length; a hit's shares are then those of the passage.

Defined cases: null or wordless texts and items match nothing; items shorter than the window are one passage; repeated items or rows
each report; ids of any type may be null; whole texts of any length are searched, a slice of text at a time; an empty benchmark or table gives an empty
result; find_leaks reads the id and text columns only, drop_leaks returns all columns whatever their names.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from mergewise.llm.common import CHUNK_BYTES, U64, bounded_batches, release, stage, sum_arrays, text_slices, word_hashes, words_of

WINDOW = 32
RANK = 64
#: Items that one pass over the documents holds; more items take more passes.
BLOCK_ITEMS = 20_000
#: Texts that fit_sample takes.
FIT_DOCS = 2_000
#: Words taken at a time (a row of the basis is held for each), and bytes of text that have about as many.
WORDS = 40_000
SLICE = 1 << 18
#: Rows of one group that grouped_sums adds one after the other.
RUN = 32
#: Hash slots of words outside the benchmark, neighbours on each side that make a word's company, and what it takes to stand for a benchmark word.
SLOTS = 1 << 15
REACH = 2
#: Words whose neighbours are added at a time, so that their vectors stay in the cache, and words whose company is then added up together.
COMPANY_ROWS, COMPANY_WORDS = 1 << 13, 1 << 16
SYNONYM, SEEN = 0.9, 8
COSINE = 0.4
LCS_SHARE = 0.6
#: Least share of a passage of a longer item: a run of 30 words always covers as much of some passage.
PASSAGE_SHARE = 0.7
ANSWER_SHARE = 0.6


def _ids(texts: pa.Array, vocab: np.ndarray, stands: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Vocabulary ids of all words, flat, and offsets. Other words have -1, or with stands what their slot stands for."""
    flat, off = words_of(texts)
    codes, _, hashes = word_hashes(flat)
    if not len(vocab) or not len(hashes):
        return np.full(len(codes), -1, np.int64), off
    at = np.minimum(np.searchsorted(vocab, hashes), len(vocab) - 1)
    other = -1 if stands is None else stands[(hashes % U64(SLOTS)).astype(np.int64)]
    return np.where(vocab[at] == hashes, at, other)[codes], off


def coded_texts(df: DataFrame, text: str, vocab: np.ndarray, keep: list[str]) -> DataFrame:
    """Staged: the columns keep, and _ids, the 32-bit numbers of the text's words: places in vocab, or len(vocab) and the slot of any other word."""
    sent = df.sparkSession.sparkContext.broadcast(vocab)

    def run(batches):
        slots = len(sent.value) + np.arange(SLOTS)
        for b in text_slices(batches, text, CHUNK_BYTES):
            ids, off = _ids(b.column(text), sent.value, slots)
            numbers = pa.Array.from_buffers(pa.binary(), b.num_rows, [None, pa.py_buffer((off * 4).astype(np.int32)), pa.py_buffer(ids.astype(np.int32))])
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in keep), numbers], names=[*keep, "_ids"])

    slim = df.select(*keep, text)
    return stage(slim.mapInArrow(run, T.StructType([*(T.StructField(c, slim.schema[c].dataType) for c in keep), T.StructField("_ids", T.BinaryType())])), "words")


def coded_slices(batches):
    """(batch, numbers of all words, offsets of the texts) of about WORDS words each."""
    for b in text_slices(batches, "_ids", 4 * WORDS):
        col = b.column("_ids").cast(pa.binary())
        off = np.frombuffer(col.buffers()[1], np.int32)[col.offset : col.offset + len(col) + 1].astype(np.int64) // 4
        data = col.buffers()[2]
        flat = np.frombuffer(data, np.int32)[off[0] : off[-1]] if data is not None and data.size else np.zeros(0, np.int32)
        yield b, flat.astype(np.int64), off - off[0]


def grouped_sums(table: np.ndarray, pick: np.ndarray, head: np.ndarray) -> np.ndarray:
    """Sum of table[pick] over each group of consecutive picks; head: where groups begin, none empty. All groups' first rows are added, then all second ones."""
    n = np.diff(head, append=len(pick))
    if n.max(initial=0) > RUN:
        parts = -(-n // RUN)
        first = np.cumsum(parts) - parts
        runs = np.repeat(head - first * RUN, parts) + np.arange(int(parts.sum())) * RUN
        part = grouped_sums(table, pick, runs)
        return grouped_sums(part, np.arange(len(part)), first)
    by = np.argsort(-n, kind="stable")
    start = head[by]
    longer = len(n) - np.cumsum(np.bincount(n, minlength=1))  # groups of more than r rows
    acc = table.take(pick[start], axis=0)
    for r in range(1, int(n.max(initial=0))):
        acc[: longer[r]] += table.take(pick[start[: longer[r]] + r], axis=0)
    out = np.empty_like(acc)
    out[by] = acc
    return out


def company(ids: np.ndarray, off: np.ndarray, weight: np.ndarray, into: np.ndarray, total: np.ndarray) -> None:
    """Add the unit latent vector of each word's neighbours to its row of total. ids: vocabulary ids or -1; into: rows of total."""
    table = np.vstack([weight, np.zeros((1, weight.shape[1]), weight.dtype)])
    # REACH places without a word (-1, the last row of table) around each text keep texts apart
    place = np.arange(len(ids)) + REACH * (1 + np.repeat(np.arange(len(off) - 1), np.diff(off)))
    spaced = np.full(len(ids) + REACH * len(off), -1, np.int64)
    spaced[place] = ids
    target = np.full(len(spaced), -1, np.int64)
    target[place] = into
    end = len(spaced) - REACH
    for a in range(REACH, end, COMPANY_WORDS):
        b = min(a + COMPANY_WORDS, end)
        unit, norm = np.empty((b - a, weight.shape[1]), weight.dtype), np.empty(b - a, weight.dtype)
        for lo in range(a, b, COMPANY_ROWS):
            hi = min(lo + COMPANY_ROWS, b)
            own = table.take(spaced[lo - REACH : hi + REACH], axis=0, mode="wrap")
            pairs = own[:-1] + own[1:]  # the two words before and the two after, each pair added once
            sums = np.add(pairs[: hi - lo], pairs[REACH + 1 : REACH + 1 + hi - lo], out=unit[lo - a : hi - a])
            size = norm[lo - a : hi - a] = np.sqrt(np.einsum("ij,ij->i", sums, sums))
            sums *= (1 / np.where(size > 0, size, 1))[:, None]
        rows = target[a:b]
        live = np.flatnonzero((norm > 0) & (rows >= 0))
        by = live[np.argsort(rows[live], kind="stable")]
        rows = rows[by]
        head = np.flatnonzero(np.diff(rows, prepend=-1))
        total[rows[head], :-1] += grouped_sums(unit, by, head)
        total[rows[head], -1] += np.diff(head, append=len(by))


def fit_company(coded: DataFrame, bench: tuple[np.ndarray, np.ndarray], weight: np.ndarray) -> np.ndarray:
    """For each slot the benchmark word that its words stand for, or -1. Every text of coded counts."""
    d, k = weight.shape
    sent = coded.sparkSession.sparkContext.broadcast(weight)

    def part(batches):
        out = np.zeros((d + SLOTS, k + 1), np.float32)
        for _, slots, off in coded_slices(batches):
            company(np.where(slots < d, slots, -1), off, sent.value, slots, out)
        return out.ravel()

    total = sum_arrays(coded.select("_ids"), part, (d + SLOTS) * (k + 1), np.float32, 1 << 18).reshape(d + SLOTS, k + 1)
    sent.unpersist()
    company(bench[0], bench[1], weight, bench[0], total)
    seen = total[:, -1].copy()
    common = total[:, :-1].sum(axis=0, dtype=np.float64) / max(seen.sum(dtype=np.float64), 1.0)  # what all words have in common tells nothing
    unit = total[:, :-1] - seen[:, None] * common.astype(np.float32)
    unit /= np.maximum(np.sqrt(np.einsum("ij,ij->i", unit, unit)), 1e-12)[:, None]
    stands = np.full(SLOTS, -1, np.int64)
    live = np.flatnonzero(seen[d:] >= SEEN)
    words = np.where(seen[:d] > 0)[0]
    known = unit[words].T.copy()
    for a in range(0, len(live) if len(words) else 0, 256):
        at = live[a : a + 256]
        close = unit[d + at] @ known
        best = close.argmax(axis=1)
        good = close[np.arange(len(at)), best] >= SYNONYM
        stands[at[good]] = words[best[good]]
    return stands


def _windows(off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Half-window blocks and passages of consecutive texts: block starts, first and last block of each passage, passage's text."""
    half = WINDOW // 2
    n = np.diff(off)
    blocks = -(-n // half)
    starts = np.repeat(off[:-1] - (np.cumsum(blocks) - blocks) * half, blocks) + np.arange(int(blocks.sum())) * half
    first_block = np.cumsum(blocks) - blocks
    passages = np.where(n > 0, np.maximum(blocks - 1, 1), 0)
    doc = np.repeat(np.arange(len(n)), passages)
    lead = np.repeat(first_block - (np.cumsum(passages) - passages), passages) + np.arange(int(passages.sum()))
    return starts, lead, doc


def passage_vectors(ids: np.ndarray, off: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Projected passages: rows of weight summed over each passage's vocabulary words. Also each passage's text and first block."""
    starts, lead, doc = _windows(off)
    if not len(lead):
        return np.zeros((0, weight.shape[1]), weight.dtype), doc, lead
    known = np.flatnonzero(ids >= 0)
    first = np.searchsorted(known, starts)
    some = np.diff(first, append=len(known)) > 0
    sums = np.zeros((len(starts), weight.shape[1]), weight.dtype)
    sums[some] = grouped_sums(weight, ids[known], first[some])
    blocks = -(-np.diff(off) // (WINDOW // 2))
    single = np.repeat(blocks == 1, np.where(np.diff(off) > 0, np.maximum(blocks - 1, 1), 0))
    vec = sums[lead].copy()
    vec[~single] += sums[lead[~single] + 1]
    return vec, doc, lead


def gram_product(ids: np.ndarray, off: np.ndarray, idf: np.ndarray, basis: np.ndarray) -> np.ndarray:
    """Transposed TF-IDF matrix of the passages (rows of unit length) times the matrix times basis.

    A passage is one or two blocks, so words are added up by block and passages by their blocks, in both directions.
    """
    out = np.zeros(basis.shape)
    starts, lead, doc = _windows(off)
    at = np.flatnonzero(ids >= 0)
    if not len(at):
        return out
    word, block = ids[at], np.searchsorted(starts, at, side="right") - 1
    blocks = -(-np.diff(off) // (WINDOW // 2))
    two = np.flatnonzero(blocks[doc] > 1)
    first, second = np.full(len(starts), -1), np.full(len(starts), -1)
    first[lead] = np.arange(len(lead))
    second[lead[two] + 1] = two
    key = np.concatenate([p[block][p[block] >= 0] * len(idf) + word[p[block] >= 0] for p in (first, second)])
    key, times = np.unique(key, return_counts=True)
    square = np.bincount(key // len(idf), weights=(times * idf[key % len(idf)]) ** 2, minlength=len(lead))
    head = np.flatnonzero(np.concatenate([[True], np.diff(block) > 0]))
    sums = np.zeros((len(starts), basis.shape[1]), np.float32)
    sums[block[head]] = grouped_sums((idf[:, None] * basis).astype(np.float32), word, head)
    passage = sums[lead]
    passage[two] += sums[lead[two] + 1]
    passage /= np.where(square > 0, square, 1.0).astype(np.float32)[:, None]
    back = np.zeros_like(sums)
    back[lead] += passage
    back[lead[two] + 1] += passage[two]
    by = np.argsort(word, kind="stable")
    head = np.flatnonzero(np.concatenate([[True], np.diff(word[by]) > 0]))
    rows = word[by][head]
    out[rows] = idf[rows, None] * grouped_sums(back, block[by], head)
    return out


def fit_basis(coded: DataFrame, bench: tuple[np.ndarray, np.ndarray], idf: np.ndarray, rank: int = RANK, passes: int = 2) -> np.ndarray:
    """Whitened right singular vectors (vocabulary x rank) of the TF-IDF matrix of all passages, coded's and the benchmark's.

    A subspace found on the benchmark is multiplied once by the whole Gram matrix, summed over tasks; its singular vectors follow from that product (Nystrom).
    """
    d = len(idf)
    k = min(rank + 16, d)
    q = np.linalg.qr(np.random.default_rng(11).standard_normal((d, k)))[0]
    for _ in range(passes):
        q = np.linalg.qr(gram_product(*bench, idf, q))[0]
    sent = coded.sparkSession.sparkContext.broadcast((idf, q))

    def part(batches):
        w, start = sent.value
        out = np.zeros_like(start)
        for _, ids, off in coded_slices(batches):
            out += gram_product(np.where(ids < d, ids, -1), off, w, start)
        return out.ravel()

    prod = sum_arrays(coded.select("_ids"), part, d * k, np.float64, 1 << 15).reshape(d, k) + gram_product(*bench, idf, q)
    sent.unpersist()
    inner = q.T @ prod
    values, vectors = np.linalg.eigh((inner + inner.T) / 2)
    sure = values > 1e-6 * values.max()
    left, root, _ = np.linalg.svd(prod @ (vectors[:, sure] / np.sqrt(values[sure])), full_matrices=False)
    return (idf[:, None] * left[:, :rank] / np.maximum(root[:rank], 1e-6)).astype(np.float32)


def fit_sample(df: DataFrame, text: str) -> DataFrame:
    """The FIT_DOCS distinct texts of least hash, whatever their copies and partitions. For trials on less; find_leaks and drop_leaks fit on every text."""
    h = F.xxhash64(text)
    last = df.where(F.col(text).isNotNull()).select(h.alias("h")).distinct().orderBy("h").limit(FIT_DOCS).agg(F.max("h")).first()[0]
    return stage(df.where(F.col(text).isNotNull() & (h <= F.lit(last).cast("long"))).select(text).distinct(), "fit")


def lcs_length(item: dict[int, int], length: int, region: np.ndarray) -> int:
    """Longest common subsequence by bit-parallel rows. item: the positions of each word as bits."""
    full = (1 << length) - 1
    v = full
    for w in region:
        m = item.get(w)
        if m:
            u = v & m
            v = ((v + u) | (v - u)) & full
    return length - v.bit_count()


def _item_model(items: list, answers: list | None, df: DataFrame, text: str, keep: tuple[str, ...] = ()) -> tuple[dict, DataFrame] | None:
    """Everything a pass needs about one block of items, and df's coded texts with the columns keep."""
    texts = pa.array([r[1] for r in items], pa.string())
    flat, off = words_of(texts)
    codes, _, hashes = word_hashes(flat)
    vocab = np.unique(hashes)
    if not len(vocab):
        return None
    coded = coded_texts(df, text, vocab, list(keep))

    def count(batches):
        out = np.zeros(len(vocab) + 1, np.int64)
        for b, ids, o in coded_slices(batches):
            doc = np.repeat(np.arange(b.num_rows), np.diff(o))
            once = np.unique((doc * len(vocab) + ids)[ids < len(vocab)])
            out[:-1] += np.bincount(once % len(vocab), minlength=len(vocab))
            out[-1] += b.num_rows
        return out

    n = sum_arrays(coded.select("_ids"), count, len(vocab) + 1)
    idf = np.log((1.0 + n[-1]) / (1.0 + n[:-1])) + 0.1
    ids = np.searchsorted(vocab, hashes)[codes]
    weight = fit_basis(coded, (ids, off), idf)
    stands = fit_company(coded, (ids, off), weight)
    release(df.sparkSession)
    vec, owner, lead = passage_vectors(ids, off, weight)
    norm = np.sqrt((vec * vec).sum(axis=1))
    good = norm > 0
    spec = []

    def positions(words: list) -> dict[int, int]:
        bits: dict[int, int] = {}
        for j, w in enumerate(words):
            bits[w] = bits.get(w, 0) | (1 << j)
        return bits

    def rarest(words: list) -> set:
        ranked = sorted(set(words), key=lambda w: (-idf[w], w))
        return set(ranked[: max(1, (len(ranked) + 3) // 4)])

    for i, (a, b) in enumerate(zip(off[:-1], off[1:])):
        words = ids[a:b].tolist()
        if answers and answers[i]:
            af, _ = words_of(pa.array([answers[i]], pa.string()))
            ac, _, ah = word_hashes(af)
            at = np.searchsorted(vocab, ah)
            telling = {int(x) if x < len(vocab) and vocab[x] == h else -2 for x, h in zip(at, ah)}
        else:
            telling = rarest(words)
        spec.append((items[i][0], positions(words), len(words), telling))
    # passages of longer items follow the items; the last one ends with its item
    n_words, half = np.diff(off), WINDOW // 2
    first_block = np.cumsum(-(-n_words // half)) + (n_words // -half)
    unit = owner.copy()
    whole = list(range(len(spec)))
    for c in np.flatnonzero(n_words[owner] > WINDOW).tolist():
        i = int(owner[c])
        end = min(int(off[i] + (lead[c] - first_block[i]) * half) + WINDOW, int(off[i + 1]))
        words = ids[end - WINDOW : end].tolist()
        unit[c] = len(spec)
        whole.append(i)
        spec.append((items[i][0], positions(words), WINDOW, rarest(words)))
    told = sorted((w, i) for i, (_, _, _, telling) in enumerate(spec) for w in telling if w >= 0)
    told_at = np.searchsorted(np.array([w for w, _ in told], np.int64), np.arange(len(vocab) + 1))
    model = {"told_at": told_at, "told": np.array([i for _, i in told], np.int64), "telling": np.array([max(1, len(x[3])) for x in spec]), "vocab": vocab, "stands": stands, "weight": weight, "vec": (vec[good] / norm[good, None]).T.copy(), "owner": owner[good], "unit": unit[good], "whole": whole, "items": spec}
    return model, coded


def _answered(ids: np.ndarray, off: np.ndarray, m: dict, answer_share: float) -> np.ndarray:
    """Sorted keys text * items + item of the pairs whose whole text holds enough of the item's answer words; every hit's pair is among them."""
    n = np.diff(m["told_at"])
    at = np.flatnonzero((ids >= 0) & (n[ids] > 0))
    doc = np.searchsorted(off, at, side="right") - 1
    once = np.unique(doc * len(n) + ids[at])
    doc, word = once // len(n), once % len(n)
    many = n[word]
    pick = np.repeat(m["told_at"][word] - (np.cumsum(many) - many), many) + np.arange(int(many.sum()))
    key, hits = np.unique(np.repeat(doc, many) * len(m["items"]) + m["told"][pick], return_counts=True)
    return key[hits >= answer_share * m["telling"][key % len(m["items"])]]


def _search(ids: np.ndarray, off: np.ndarray, m: dict, cosine: float, lcs_share: float, answer_share: float) -> list[tuple]:
    """(row, item id, cosine, lcs share, answer share, start word, end word) of the hits in texts, best region for each row and item. ids: what the texts' words are or stand for."""
    vec, doc, lead = passage_vectors(ids, off, m["weight"])
    if not len(vec):
        return []
    vec /= np.maximum(np.sqrt(np.einsum("ij,ij->i", vec, vec)), 1e-9)[:, None]
    found = []
    for a in range(0, len(vec), 4096):
        sims = vec[a : a + 4096] @ m["vec"]
        at = np.flatnonzero(sims.ravel() >= cosine)
        found.append((at // sims.shape[1] + a, at % sims.shape[1], sims.ravel()[at]))
    row, col, sim = (np.concatenate([f[i] for f in found]) for i in range(3))
    told = _answered(ids, off, m, answer_share)
    long = m["unit"][col] != m["owner"][col]
    unit = np.concatenate([m["owner"][col], m["unit"][col[long]]])
    row, sim = np.concatenate([row, row[long]]), np.concatenate([sim, sim[long]])
    keep = np.isin(doc[row] * len(m["items"]) + unit, told)
    row, unit, sim = row[keep], unit[keep], sim[keep]
    half = WINDOW // 2
    first_block = np.cumsum(-(-np.diff(off) // half)) + (np.diff(off) // -half)
    best: dict[tuple, tuple] = {}
    tried = set()
    for r, u, s in zip(row.tolist(), unit.tolist(), sim.tolist()):
        d, item = int(doc[r]), m["whole"][u]
        name, bits, length, telling = m["items"][u]
        at = int(lead[r] - first_block[d]) * half
        lo, hi = max(0, at - length), min(int(off[d + 1] - off[d]), at + WINDOW + length)
        if (d, u, lo) in tried:
            continue
        tried.add((d, u, lo))
        region = ids[off[d] + lo : off[d] + hi].tolist()
        answer = len(telling.intersection(region)) / len(telling)
        if answer < answer_share:
            continue
        share = lcs_length(bits, length, region) / length
        # whole items are all tried before passages, and a hit of the whole item is the one reported
        least = lcs_share if u == item else max(lcs_share, PASSAGE_SHARE)
        known = best.get((d, item))
        if share >= least and (known is None or (known[6] == (u == item) and share > known[1])):
            best[(d, item)] = (name, share, s, answer, lo, hi, u == item)
    return [(d, v[0], v[2], v[1], v[3], v[4], v[5]) for (d, _), v in best.items()]


def _blocks(bench: DataFrame, item_col: str, text_col: str, answer_col: str | None):
    """Blocks of at most BLOCK_ITEMS items in id order, read one at a time."""
    bounded_batches(bench.sparkSession)
    cols = [F.col(item_col).alias("i"), F.col(text_col).alias("t"), F.col(answer_col).alias("a") if answer_col else F.lit(None).cast("string").alias("a")]
    rows = bench.select(*cols).where("t is not null").orderBy("i", "t").toLocalIterator()
    block = []
    for r in rows:
        block.append(r)
        if len(block) == BLOCK_ITEMS:
            yield block
            block = []
    if block:
        yield block


def find_leaks(df: DataFrame, bench: DataFrame, id_col: str, text_col: str, item_col: str = "item_id", bench_text: str = "text", answer_col: str | None = None, cosine: float = COSINE, lcs_share: float = LCS_SHARE, answer_share: float = ANSWER_SHARE) -> DataFrame:
    """id, item, cosine, lcs_share, answer_share, start_word and end_word of every document region that repeats or paraphrases an item."""
    spark = df.sparkSession
    src = df.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"))
    kinds = f"`{id_col}` {src.schema['_id'].dataType.simpleString()}, `{item_col}` {bench.schema[item_col].dataType.simpleString()}, cosine double, lcs_share double, answer_share double, start_word long, end_word long"
    out = None
    for block in _blocks(bench, item_col, bench_text, answer_col):
        model = _item_model([(r["i"], r["t"]) for r in block], [r["a"] for r in block], src, "_text", ("_id",))
        if model is None:
            continue
        sent = spark.sparkContext.broadcast(model[0])  # bounded by BLOCK_ITEMS

        def run(batches, sent=sent):
            names = [id_col, item_col, "cosine", "lcs_share", "answer_share", "start_word", "end_word"]
            m = sent.value
            meant = np.concatenate([np.arange(len(m["vocab"])), m["stands"]])
            for b, ids, off in coded_slices(batches):
                hits = _search(meant[ids], off, m, cosine, lcs_share, answer_share)
                at = pa.array([h[0] for h in hits], pa.int64())
                cols = [pa.array([h[i] for h in hits]) for i in range(1, 7)] if hits else None
                if cols:
                    yield pa.RecordBatch.from_arrays([b.column("_id").take(at), cols[0], *(c.cast(pa.float64()) for c in cols[1:4]), *(c.cast(pa.int64()) for c in cols[4:])], names=names)

        hits = model[1].mapInArrow(run, kinds)
        out = hits if out is None else out.unionByName(hits)
    return out if out is not None else spark.createDataFrame([], kinds)


def drop_leaks(df: DataFrame, bench: DataFrame, text_col: str, item_col: str = "item_id", bench_text: str = "text", answer_col: str | None = None, cosine: float = COSINE, lcs_share: float = LCS_SHARE, answer_share: float = ANSWER_SHARE) -> DataFrame:
    """df without the rows whose text has a leak, decided in the pass that reads them; all columns stay."""
    out = df
    for block in _blocks(bench, item_col, bench_text, answer_col):
        model = _item_model([(r["i"], r["t"]) for r in block], [r["a"] for r in block], df.select(F.col(text_col).alias("_text")), "_text")
        if model is None:
            continue
        sent = df.sparkSession.sparkContext.broadcast(model[0])

        def run(batches, sent=sent):
            m = sent.value
            for b in text_slices(batches, text_col, SLICE):
                keep = np.ones(b.num_rows, bool)
                keep[[h[0] for h in _search(*_ids(b.column(text_col), m["vocab"], m["stands"]), m, cosine, lcs_share, answer_share)]] = False
                yield b.filter(pa.array(keep))

        out = out.mapInArrow(run, df.schema)
    return out
