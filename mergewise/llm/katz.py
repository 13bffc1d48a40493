"""Katz backoff language model over word trigrams, stored in partitioned tables and evaluated from the longest context down.

Tokens are words (lower-cased A-Z) and one end per text; the two tokens before a text's first are start markers. Counts up to
DISCOUNTED are Good-Turing discounted at each of the three orders. p(w | u v) is the discounted trigram estimate where (u, v, w) was
seen and alpha(u v) p(w | v) elsewhere, p(w | v) likewise from bigrams and single words; every alpha is computed from all of its
context's own continuations, so that every distribution sums to one. Mass that discounting frees among single words goes to one
class of unknown words.

1. Counting. A chunk of texts sends each of its distinct trigrams once, with its training count, to the bucket of its middle word: there
   the trigrams, their bigrams (v, w) and both contexts meet. Buckets merge their chunks and store the counts.
2. Word totals. Buckets send partial word counts to the words' own buckets, which answer with totals.
3. Tables. Each bucket stores, for its middle words, single words, bigrams and trigrams with their counts and each context's alpha.
4. Scoring, WAVES times over a share of the documents so that less waits on disk: chunks ask each bucket for their distinct trigrams, buckets look
   them up in the stored table and answer, and chunks add the answers up for their documents.

Nothing meets in one task in proportion to its frequency: a trigram is sent once by a chunk, however often it occurs there. Middle words
with more than a quarter of a bucket's share of a sample's tokens (at most HOT of them) are spread by their left neighbour, and pairs of words that
are so common by the whole trigram; their sums are made over all buckets (a fixed number of sums reaches the driver and all tasks).

Words are compared as 64-bit hashes. The input must give the same rows each time that it is read. Defined cases: a null text is empty and has one
token, the end; texts of any length are read whole; a null training mark counts as not trained; without training rows all tokens are unknown;
ids of any type may be null or repeat, each row has its own result; tables without rows give no rows; other columns are not read.
"""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mergewise.llm.common import U64, buckets_for, discard, fold, mix, release, shared_dir, stage, sum_arrays, text_slices, word_hashes, words_of

#: Largest count that is discounted.
DISCOUNTED = 5
#: Most middle words, and most pairs, that are spread over buckets, and documents of the sample that names them (this changes routing only).
HOT, HOT_DOCS = 1024, 4000
CHUNK_TEXT = 8 << 20
#: Passes of the scoring step, each over the documents of one share of a hash.
WAVES = 3
#: Units of a logarithm in an answer.
UNIT = float(1 << 19)
#: Words of the sample that messages name by their rank instead of their hash (this changes the messages' size only).
COMMON = 1 << 16
#: Bytes of input for each bucket.
BUCKET = 4 << 20
_START, _END = U64(0x9AE16A3B2F90404F), U64(0xC3A5C85C97CB3127)
_DT = [np.uint8, np.uint16, np.uint32, np.uint64, np.int64, np.float64, np.float32]
_K = DISCOUNTED + 1


def _small(a: np.ndarray) -> np.ndarray:
    top = int(a.max(initial=0))
    return a.astype(np.uint8 if top < 1 << 8 else np.uint16 if top < 1 << 16 else np.uint32 if top < 1 << 32 else np.uint64)


def pack(*arrays: np.ndarray) -> bytes:
    """Arrays as one compressed value; wide integers are stored byte plane by byte plane, and planes of zeros are left out."""
    head, body = [len(arrays)], []
    for a in arrays:
        a = np.ascontiguousarray(a)
        planes = a.view(np.uint8).reshape(-1, a.itemsize).T
        used = np.bitwise_or.reduce(a.view(f"u{a.itemsize}"), keepdims=True).view(np.uint8).astype(bool).tolist() if a.itemsize > 1 else [True]
        head += [_DT.index(a.dtype.type), len(a), sum(1 << i for i, u in enumerate(used) if u)]
        body += [planes[i].tobytes() for i, u in enumerate(used) if u]
    raw = np.array(head, np.int64).tobytes() + b"".join(body)
    return len(raw).to_bytes(8, "little") + pa.compress(raw, codec="zstd", asbytes=True)


def unpack(data) -> list[np.ndarray]:
    raw = pa.decompress(data[8:], decompressed_size=int.from_bytes(data[:8], "little"), codec="zstd", asbytes=True)
    n = int(np.frombuffer(raw, np.int64, 1)[0])
    head = np.frombuffer(raw, np.int64, 1 + 3 * n)
    at, out = head.nbytes, []
    for i in range(n):
        dt, size, used = np.dtype(_DT[head[1 + 3 * i]]), int(head[2 + 3 * i]), int(head[3 + 3 * i])
        if dt.itemsize == 1:
            out.append(np.frombuffer(raw, dt, size, at))
            at += size
            continue
        a = np.zeros(size, dt)
        planes = a.view(np.uint8).reshape(-1, dt.itemsize)
        for j in range(dt.itemsize):
            if used >> j & 1:
                planes[:, j] = np.frombuffer(raw, np.uint8, size, at)
                at += size
        out.append(a)
    return out


def discounts(n: np.ndarray, k: int = DISCOUNTED) -> np.ndarray:
    """Good-Turing factors for counts 0..k from counts of counts n[1..k+1]; 1 where the estimate is not usable."""
    d = np.ones(k + 1)
    if n[1] <= 0:
        return d
    common = (k + 1) * n[k + 1] / n[1]
    for r in range(1, k + 1):
        if n[r] > 0 and n[r + 1] > 0 and common < 1:
            x = ((r + 1) * n[r + 1] / (r * n[r]) - common) / (1 - common)
            if 0 < x < 1:
                d[r] = x
    return d


def _discounted(c: np.ndarray, d: np.ndarray) -> np.ndarray:
    return c * d[np.where(c <= DISCOUNTED, c, 0).astype(np.int64)]


def _among(table: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(whether x is in the sorted table, its place)."""
    if not len(table):
        return np.zeros(len(x), bool), np.zeros(len(x), np.int64)
    at = np.minimum(np.searchsorted(table, x), len(table) - 1)
    return table[at] == x, at


def _runs(x: np.ndarray) -> np.ndarray:
    """Where equal neighbours of x begin."""
    return np.flatnonzero(np.concatenate([[True], x[1:] != x[:-1]])) if len(x) else np.zeros(0, np.int64)


def _distinct(x: np.ndarray) -> np.ndarray:
    """The sorted distinct values of x, by sorting (unique() hashes them first, which takes longer)."""
    x = np.sort(x)
    return x[_runs(x)]


def _lengths(heads: np.ndarray, n: int) -> np.ndarray:
    return np.diff(np.append(heads, n))


def _add(x: np.ndarray, heads: np.ndarray) -> np.ndarray:
    return np.add.reduceat(x, heads) if len(heads) else np.zeros(0, x.dtype)


def _keys(v: np.ndarray, u: np.ndarray, w: np.ndarray, n: int):
    """(numbers that order triples below n by v, u, w, and a function that takes the numbers apart)."""
    if n < 1 << 21:
        m = U64(n)
        key = (v.astype(np.uint64) * m + u.astype(np.uint64)) * m + w.astype(np.uint64)
        return key, lambda k: ((k // (m * m)).astype(np.int64), (k // m % m).astype(np.int64), (k % m).astype(np.int64))
    pairs, at = np.unique(v * n + u, return_inverse=True)
    key = at.astype(np.uint64) * U64(n) + w.astype(np.uint64)
    return key, lambda k: (pairs[k // U64(n)] // n, pairs[k // U64(n)] % n, (k % U64(n)).astype(np.int64))


def _sample(src: DataFrame, share: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """From a sample of documents: sorted hashes of the middle words, and of the pairs, that have at least this share of its tokens (the start marker and its pair are
    always among them), and the hashes of its COMMON most frequent words, frequent first."""

    def count(batches):
        for b in text_slices(batches, "_text"):
            flat, off = words_of(b.column("_text"))
            codes, _, hashes = word_hashes(flat)
            n = np.bincount(codes, minlength=len(hashes))
            inside = np.ones(max(len(codes) - 1, 0), bool)
            inside[off[1:-1][(off[1:-1] > 0) & (off[1:-1] < len(codes))] - 1] = False
            h = hashes[codes]
            pairs, m = np.unique(fold([h[:-1][inside], h[1:][inside]], 2), return_counts=True) if len(h) > 1 else (np.zeros(0, U64), np.zeros(0, np.int64))
            for kind, x, c in ((0, hashes, n), (1, pairs, m)):
                top = np.argsort(-c, kind="stable")[: 4 * HOT if kind else COMMON]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(top), kind, np.int32)), pa.array(x[top].view(np.int64)), pa.array(c[top].astype(np.int64))], names=["kind", "h", "n"])
            yield pa.RecordBatch.from_arrays([pa.array([2], pa.int32()), pa.array([0], pa.int64()), pa.array([len(codes) + b.num_rows], pa.int64())], names=["kind", "h", "n"])

    total = max(1, src.count())
    picked = src.where(F.shiftrightunsigned(F.xxhash64("_id"), 11) < float(1 << 53) * min(1.0, HOT_DOCS / total))
    sums = picked.mapInArrow(count, "kind int, h long, n long").groupBy("kind", "h").agg(F.sum("n").alias("n"))
    sums = stage(sums, "hot")
    tokens = sums.where("kind = 2").agg(F.sum("n")).first()[0] or 0
    out = []
    for kind, own in ((0, [_START]), (1, [fold([np.array([_START]), np.array([_START])], 2)[0]])):
        rows = sums.where(f"kind = {kind}").where(F.col("n") >= max(2.0, share * tokens)).orderBy(F.desc("n"), "h").limit(HOT).collect()
        out.append(np.unique(np.concatenate([np.array([r["h"] for r in rows], np.int64).view(np.uint64), np.array(own, np.uint64)])))
    first = sums.where("kind = 0").orderBy(F.desc("n"), "h").limit(COMMON).toArrow().column("h")
    marks = np.array([_START, _END], np.uint64)
    found = first.to_numpy().view(np.uint64) if len(first) else np.zeros(0, np.uint64)
    return out[0], out[1], np.concatenate([marks, found[~np.isin(found, marks)]])


class _Listed:
    """A chunk's distinct trigrams (v, u, w: places among its words), ordered by bucket and then by v, u, w, with the documents that hold them."""

    def __init__(self, texts: pa.Array, n_buckets: int, hot: np.ndarray, hot_pairs: np.ndarray, common: tuple[np.ndarray, np.ndarray]):
        flat, off = words_of(texts)
        codes, _, hashes = word_hashes(flat)
        docs, self.size = len(off) - 1, np.diff(off) + 1
        name = np.append(hashes, [_START, _END])
        home = (mix(name ^ U64(0x77)) % U64(n_buckets)).astype(np.int64)
        home[_among(hot, name)[0]] = n_buckets
        named = np.argsort(name)
        by_home = np.argsort(home[named].astype(np.uint16) if n_buckets < 1 << 16 else home[named], kind="stable")
        by = named[by_home]
        rank = np.empty_like(by)
        rank[by] = np.arange(len(by))
        self.name, home = name[by], home[by]
        is_common, at = _among(name[named], common[0])
        self.n_common = len(common[0])
        slot = np.full(len(name), -1, np.int64)
        slot[at[is_common]] = common[1][is_common]
        self.slot = slot[by_home]
        n, ends = len(name), np.cumsum(self.size) - 1
        w = np.full(int(self.size.sum()), rank[-1], np.int64)
        inner = np.ones(len(w), bool)
        inner[ends] = False
        w[inner] = rank[:-2][codes]
        first = ends - self.size + 1
        v = np.empty_like(w)
        v[1:] = w[:-1]
        v[first] = rank[-2]
        u = np.empty_like(w)
        u[1:] = v[:-1]
        u[first] = rank[-2]
        doc = np.repeat(np.arange(docs), self.size)
        key, apart = _keys(v, u, w, n)
        if n**3 * docs < 1 << 64 and n < 1 << 21:
            both = np.sort(key * U64(docs) + doc.astype(np.uint64))
            heads = _runs(both)
            tri, self.doc = both[heads] // U64(docs), (both[heads] % U64(docs)).astype(np.int64)
        else:
            by = np.argsort(key, kind="stable")  # documents follow each other already
            key, doc = key[by], doc[by]
            heads = np.flatnonzero(np.concatenate([[True], (key[1:] != key[:-1]) | (doc[1:] != doc[:-1])])) if len(key) else np.zeros(0, np.int64)
            tri, self.doc = key[heads], doc[heads]
        self.times = _lengths(heads, len(w))
        self.head = _runs(tri)
        self.many = _lengths(self.head, len(tri))
        self.v, self.u, self.w = apart(tri[self.head])
        bucket = home[self.v]
        t = np.flatnonzero(bucket == n_buckets)
        if len(t):
            uh, vh, wh = self.name[self.u[t]], self.name[self.v[t]], self.name[self.w[t]]
            pair = fold([uh, vh], 2)
            bucket[t] = (np.where(_among(hot_pairs, pair)[0], fold([uh, vh, wh], 3), mix(pair)) % U64(n_buckets)).astype(np.int64)
        self.order = np.argsort(bucket.astype(np.uint16) if n_buckets < 1 << 16 else bucket, kind="stable")
        self.cuts = np.searchsorted(bucket[self.order], np.arange(n_buckets + 1))

    def postings(self) -> list[np.ndarray]:
        """Documents and times of all trigrams in message order."""
        m = self.many[self.order]
        pick = np.repeat(self.head[self.order] - (np.cumsum(m) - m), m) + np.arange(int(m.sum()))
        return [_small(m), _small(self.doc[pick]), _small(self.times[pick])]

    def messages(self):
        """(bucket, places in the chunk's list, packed trigrams) of every bucket that has some."""
        mark = np.zeros(len(self.name), bool)
        for k in np.flatnonzero(np.diff(self.cuts)):
            at = self.order[self.cuts[k] : self.cuts[k + 1]]
            v, u, w = self.v[at], self.u[at], self.w[at]
            if 24 * len(at) > len(mark):
                mark[:] = False
                mark[v] = mark[u] = mark[w] = True
                used = np.flatnonzero(mark)
            else:
                used = _distinct(np.concatenate([v, u, w]))
            rare = used[self.slot[used] < 0]
            rare = rare[np.argsort(self.name[rare])]
            self.slot[rare] = self.n_common + np.arange(len(rare))
            yield int(k), at, trigram_arrays(self.name[rare], self.slot[v], self.slot[u], self.slot[w], self.n_common)
            self.slot[rare] = -1


def _steps(words: np.ndarray) -> np.ndarray:
    """Sorted hashes as differences."""
    with np.errstate(over="ignore"):
        return np.diff(words, prepend=U64(0))


def _from_steps(steps: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        return np.cumsum(steps, dtype=np.uint64)


def trigram_arrays(words: np.ndarray, v: np.ndarray, u: np.ndarray, w: np.ndarray, n_common: int = 0) -> list[np.ndarray]:
    """Sorted words, numbered from n_common on, as differences, and trigrams (grouped by v, then u) as nested runs."""
    steps = _steps(words)
    heads = _runs(v * (n_common + len(words) + 1) + u)
    top = _runs(v[heads])
    return [steps, _small(v[heads][top]), _small(_lengths(top, len(heads))), _small(u[heads]), _small(_lengths(heads, len(v))), _small(w)]


def trigrams_of(arrays: list[np.ndarray]) -> tuple[np.ndarray, ...]:
    """words, v, u, w, and where contexts begin, from trigram_arrays."""
    steps, v, vn, u, un, w = arrays
    words = _from_steps(steps)
    un = un.astype(np.int64)
    return words, np.repeat(np.repeat(v.astype(np.int64), vn), un), np.repeat(u.astype(np.int64), un), w.astype(np.int64), np.cumsum(un) - un


def _chunks(batches, n_buckets: int, hot: np.ndarray, hot_pairs: np.ndarray, common: np.ndarray):
    """(number, rows, their trigrams) of each chunk of this task."""
    by = np.argsort(common)
    ranks = (common[by], by)
    part, seq = TaskContext.get().partitionId(), 0
    for b in text_slices(batches, "_text", CHUNK_TEXT):
        for a in range(0, b.num_rows, 65536):
            s = b.slice(a, 65536)
            yield (part << 24) + seq, s, _Listed(s.column("_text"), n_buckets, hot, hot_pairs, ranks)
            seq += 1


def _rows(rows: list, *kinds) -> list[pa.Array]:
    return [pa.array(c, t) for c, t in zip(zip(*rows) if rows else [[]] * len(kinds), kinds)]


_COUNTED = ("bucket", "data")
_ASKED = ("bucket", "kind", "dest", "data")


def _counted(batches, names: np.ndarray, hot: np.ndarray, hot_pairs: np.ndarray, common: np.ndarray):
    """Rows (bucket, data): a chunk's trigrams of a bucket with their training counts."""
    for _, s, listed in _chunks(batches, len(names), hot, hot_pairs, common):
        train = np.asarray(s.column("_train"), bool)
        seen = _add(listed.times * train[listed.doc], listed.head)
        rows = [(int(names[k]), pack(*x, _small(seen[at]))) for k, at, x in listed.messages()]
        yield pa.RecordBatch.from_arrays(_rows(rows, pa.int32(), pa.binary()), names=list(_COUNTED))


def _dealt(words: np.ndarray, n_buckets: int):
    """(bucket, places) of words by the bucket that holds their totals."""
    dest = (mix(words ^ U64(0x5555)) % U64(n_buckets)).astype(np.int64)
    by = np.argsort(dest, kind="stable")
    cuts = np.searchsorted(dest[by], np.arange(n_buckets + 1))
    return [(int(k), by[cuts[k] : cuts[k + 1]]) for k in np.flatnonzero(np.diff(cuts))]


class _Sums:
    """The places of all global sums in one vector: counts of counts by order, types and tokens, and sums by class of count for hot words and pairs."""

    def __init__(self, hot: int, pairs: int):
        at, self.place = 0, {}
        for name, size in (("n1", _K + 1), ("n2", _K + 1), ("n3", _K + 1), ("types", 1), ("tokens", 1), ("hot", hot * _K), ("low", hot * _K), ("pair", pairs * _K)):
            self.place[name] = slice(at, at + size)
            at += size
        self.size = at

    def packed(self, **parts: np.ndarray) -> bytes:
        total = np.zeros(self.size, np.int64)
        for name, x in parts.items():
            total[self.place[name]] = x
        used = np.flatnonzero(total)
        return pack(_small(used), total[used])

    def total(self, df: DataFrame) -> np.ndarray:
        size = self.size

        def add(batches):
            out = np.zeros(size, np.int64)
            for b in batches:
                for x in b.column("data"):
                    at, v = unpack(x.as_buffer().to_pybytes())
                    out[at] += v
            return out

        return sum_arrays(df.select("data"), add, size)


def _of_counts(c: np.ndarray) -> np.ndarray:
    """How many counts are 1, 2, ... DISCOUNTED + 1, by count."""
    return np.bincount(c[(c > 0) & (c <= _K)], minlength=_K + 1)[: _K + 1].astype(np.int64)


def _class(c: np.ndarray) -> np.ndarray:
    return np.where(c <= DISCOUNTED, c, 0)


def _merged(blobs: list, common: np.ndarray) -> tuple[np.ndarray, ...]:
    """words, v, u, w and count of a bucket's distinct trigrams, in order."""
    parts = [unpack(x) for x in blobs]
    words = _distinct(np.concatenate([common, *(_from_steps(p[0]) for p in parts)]))
    placed = np.searchsorted(words, common)
    keys, counts, apart = [], [], None
    for p in parts:
        rare, v, u, w, _ = trigrams_of(p[:6])
        place = np.concatenate([placed, np.searchsorted(words, rare)])
        if len(words) < 1 << 21:
            key, apart = _keys(place[v], place[u], place[w], len(words))
        else:
            key = np.stack([place[v], place[u], place[w]])
        keys.append(key)
        counts.append(p[6])
    del parts
    key, count = np.concatenate(keys, axis=-1), np.concatenate(counts)
    del keys, counts
    if apart is None:
        key, apart = _keys(*key, len(words))
    by = np.argsort(key)
    key = key[by]
    heads = _runs(key)
    count = _add(count[by].astype(np.int64), heads)
    del by
    v, u, w = apart(key[heads])
    used = np.zeros(len(words), bool)
    used[v] = used[u] = used[w] = True
    rank = np.cumsum(used) - 1
    return words[used], rank[v], rank[u], rank[w], count


def _stored_counts(bucket: int, blobs: list, n_buckets: int, hot: np.ndarray, hot_pairs: np.ndarray, common: np.ndarray, sums: _Sums) -> list[tuple]:
    """From all chunks' messages, rows (bucket, kind, dest, data): 5 the bucket's counts; 0 words with partial counts and, for hot middle words before them, partial bigram counts; 2 sums."""
    words, v, u, w, c = _merged(blobs, common)
    n = len(words)
    is_hot, hot_at = _among(hot, words)
    asked = np.flatnonzero(np.bincount(w, minlength=n))
    local = np.bincount(w, c, n).astype(np.int64)[asked]
    t = np.flatnonzero(is_hot[v])
    link = w[t] * len(hot) + hot_at[v[t]]
    by = np.argsort(link)
    heads = _runs(link[by])
    link_count = _add(c[t][by], heads)
    link = link[by][heads]
    links = np.bincount(link // len(hot), minlength=n)[asked]
    start = np.cumsum(links) - links
    seen = c > 0
    rows = [(bucket, 5, bucket, pack(*trigram_arrays(words, v[seen], u[seen], w[seen]), _small(c[seen]), _small(asked), _small(links), _small(link % len(hot))))]
    for k, at in _dealt(words[asked], n_buckets):
        m = links[at]
        pick = np.repeat(start[at] - (np.cumsum(m) - m), m) + np.arange(int(m.sum()))
        rows.append((bucket, 0, k, pack(_steps(words[asked[at]]), _small(local[at]), _small(m), _small(link[pick] % len(hot)), _small(link_count[pick]))))
    cold = ~is_hot[v] & seen
    by = np.argsort(v[cold] * n + w[cold])
    key = (v[cold] * n + w[cold])[by]
    bigram = _add(c[cold][by], _runs(key))
    t = np.flatnonzero(is_hot[v] & seen)
    inside, pair = _among(hot_pairs, fold([words[u[t]], words[v[t]]], 2)) if len(t) else (np.zeros(0, bool), np.zeros(0, np.int64))
    by_pair = np.bincount(pair[inside] * _K + _class(c[t][inside]), c[t][inside], len(hot_pairs) * _K).astype(np.int64)
    rows.append((bucket, 2, bucket, sums.packed(n2=_of_counts(bigram), n3=_of_counts(c[seen]), pair=by_pair)))
    return rows


def _word_totals(rows: list[tuple], n_hot: int, sums: _Sums) -> list[tuple]:
    """From (bucket, data) of all that ask a word bucket: rows (bucket, kind, data), 0 totals of words and of their links as asked, 2 sums."""
    asks = [(src, _from_steps(x[0]), *x[1:]) for src, x in ((src, unpack(data)) for src, data in rows)]
    words, at_word = np.unique(np.concatenate([a[1] for a in asks]), return_inverse=True)
    total = np.bincount(at_word, np.concatenate([a[2] for a in asks]).astype(float), len(words)).astype(np.int64)
    links = np.concatenate([a[3] for a in asks]).astype(np.int64)
    key = np.repeat(at_word, links) * n_hot + np.concatenate([a[4] for a in asks]).astype(np.int64)
    bigrams, at_link = np.unique(key, return_inverse=True)
    both = np.bincount(at_link, np.concatenate([a[5] for a in asks]).astype(float), len(bigrams)).astype(np.int64)
    out, i, j = [], 0, 0
    for a in asks:
        m = int(a[3].sum())
        out.append((a[0], 0, pack(_small(total[at_word[i : i + len(a[1])]]), _small(both[at_link[j : j + m]]))))
        i, j = i + len(a[1]), j + m
    live = both > 0
    h, c, lower = (bigrams % n_hot)[live], both[live], total[bigrams // n_hot][live]
    # class 0 sums the larger counts themselves; of lower orders the other classes count words
    by_hot = np.bincount(h * _K + _class(c), c, n_hot * _K).astype(np.int64)
    low = np.bincount(h * _K + _class(lower), np.where(lower <= DISCOUNTED, 1, lower), n_hot * _K).astype(np.int64)
    out.append((-1, 2, sums.packed(n1=_of_counts(total), n2=_of_counts(c), types=(total > 0).sum(), tokens=total.sum(), hot=by_hot, low=low)))
    return out


def global_model(total: np.ndarray, sums: _Sums, hot: np.ndarray, hot_pairs: np.ndarray) -> dict:
    """Discounts, single-word totals, and the contexts that are spread over buckets (pair_alpha is added when the tables are made)."""
    part = {k: total[v] for k, v in sums.place.items()}
    m = {"hot": hot, "hot_pairs": hot_pairs, "types": int(part["types"][0]), "tokens": int(part["tokens"][0])}
    m |= {f"d{i}": discounts(part[f"n{i}"]) for i in (1, 2, 3)}
    n, tokens = part["n1"], float(max(m["tokens"], 1))
    kept = sum(n[r] * r * (m["d1"][r] - 1) for r in range(1, _K)) / tokens + (1.0 if m["tokens"] else 0.0)
    m["scale"] = 1.0 if 1 - kept > 1e-12 else tokens / (tokens + 1)
    m["unknown"] = max(1 - kept * m["scale"], 1e-12)
    r = np.arange(_K)
    hot_sum, low = part["hot"].reshape(-1, _K), part["low"].reshape(-1, _K)
    lower = (low * np.where(r == 0, 1.0, r * m["d1"])).sum(axis=1) * m["scale"] / tokens
    m["hot_total"] = hot_sum.sum(axis=1)
    m["hot_keep"], m["hot_alpha"] = backoff(m["hot_total"], (hot_sum * np.append(1.0, m["d2"][1:])).sum(axis=1), lower)
    pair = part["pair"].reshape(-1, _K)
    m["pair_total"], m["pair_used"] = pair.sum(axis=1), (pair * np.append(1.0, m["d3"][1:])).sum(axis=1)
    return m


def _single(c: np.ndarray, m: dict) -> np.ndarray:
    """Probabilities of words with training counts c."""
    return np.where(c > 0, _discounted(c, m["d1"]) * m["scale"] / max(m["tokens"], 1), m["unknown"])


def _table(data: bytes, replies: list[tuple], m: dict, n_buckets: int) -> tuple[bytes, np.ndarray]:
    """A bucket's n-gram table, and its part of the lower-order mass seen after each hot pair.

    Arrays: words, trigrams as in trigram_arrays (but w by its place in the run of v's bigrams) and their counts; alpha of each context (u, v); word counts; bigrams as runs of v with w and count; total, factor and alpha of each v.
    """
    arrays = unpack(data)
    words, v, u, w, heads = trigrams_of(arrays[:6])
    c, asked, links, link_hot = arrays[6].astype(np.int64), arrays[7].astype(np.int64), arrays[8].astype(np.int64), arrays[9].astype(np.int64)
    n, answer = len(words), dict(replies)
    cw, start, link_total = np.zeros(n, np.int64), np.cumsum(links) - links, np.zeros(len(link_hot), np.int64)
    for k, at in _dealt(words[asked], n_buckets):
        total, both = unpack(answer[k])
        cw[asked[at]] = total
        k_links = links[at]
        link_total[np.repeat(start[at] - (np.cumsum(k_links) - k_links), k_links) + np.arange(int(k_links.sum()))] = both
    is_hot, hot_at = _among(m["hot"], words)
    cold = ~is_hot[v]
    key = v[cold] * n + w[cold]
    by = np.argsort(key)
    first = _runs(key[by])
    live = link_total > 0
    own = np.searchsorted(words, m["hot"])
    hot_key = own[link_hot[live]] * n + np.repeat(asked, links)[live]
    key, count = np.concatenate([key[by][first], hot_key]), np.concatenate([_add(c[cold][by], first), link_total[live]])
    by = np.argsort(key)
    key, count = key[by], count[by]
    bv, bw = key // n, key % n
    top = _runs(bv)
    names = bv[top]
    total, used = _add(count, top), _add(_discounted(count, m["d2"]), top)
    keep, alpha = backoff(total, used, _add(_single(cw[bw], m), top))
    spread = is_hot[names]
    total[spread], keep[spread], alpha[spread] = m["hot_total"][hot_at[names[spread]]], m["hot_keep"][hot_at[names[spread]]], m["hot_alpha"][hot_at[names[spread]]]
    p2 = _discounted(count, m["d2"]) * np.repeat(keep / np.maximum(total, 1), _lengths(top, len(bv)))
    at = np.searchsorted(key, v * n + w) if len(v) else np.zeros(0, np.int64)
    lower, place = p2[at], at - np.repeat(top, _lengths(top, len(bv)))[at]
    mass = _add(lower, heads)
    _, alpha3 = backoff(_add(c, heads), _add(_discounted(c, m["d3"]), heads), mass)
    pair_low = np.zeros(len(m["hot_pairs"]))
    inside, pair = _among(m["hot_pairs"], fold([words[u[heads]], words[v[heads]]], 2)) if len(heads) else (np.zeros(0, bool), None)
    if inside.any():
        pair_low += np.bincount(pair[inside], mass[inside], len(pair_low))
    return pack(*arrays[:5], _small(place), arrays[6], alpha3.astype(np.float32), _small(cw), _small(names), _small(_lengths(top, len(bv))), _small(bw), _small(count), _small(total), keep, alpha.astype(np.float32)), pair_low


class _Lookup:
    """A bucket's stored table, evaluated recursively."""

    def __init__(self, data: bytes, m: dict, common: np.ndarray):
        a = unpack(data)
        self.m = m
        self.words, v, u, place, self.heads = trigrams_of(a[:6])
        self.n, self.c, self.cw = len(self.words), a[6].astype(np.int64), a[8].astype(np.int64)
        self.context = (v * self.n + u)[self.heads]
        self.v, run, bw, self.bc = a[9].astype(np.int64), a[10].astype(np.int64), a[11].astype(np.int64), a[12].astype(np.int64)
        self.bi = np.repeat(self.v, run) * self.n + bw
        w = bw[(np.cumsum(run) - run)[np.searchsorted(self.v, v)] + place] if len(v) else place
        self.tri = np.repeat(np.arange(len(self.heads)), _lengths(self.heads, len(self.c))) * self.n + w
        total, used = _add(self.c, self.heads), _add(_discounted(self.c, m["d3"]), self.heads)
        self.alpha3, self.norm3 = a[7].astype(float), backoff(total, used, np.zeros(len(total)))[0] / np.maximum(total, 1)
        self.norm2, self.alpha2 = a[14] / np.maximum(a[13].astype(np.int64), 1), a[15].astype(float)
        self.common = common

    def evaluate(self, messages: list[bytes]) -> list[bytes]:
        """For each message of trigrams, -log10 p(w | u v) in units of UNIT and the training count of w."""
        lists = [trigrams_of(unpack(x)) for x in messages]
        size = [len(x[1]) for x in lists]
        common = np.searchsorted(self.words, self.common)
        places = [np.concatenate([common, np.searchsorted(self.words, x[0])]) for x in lists]
        v, u, w = (np.concatenate([p[x[i]] for p, x in zip(places, lists)]) for i in (1, 2, 3))
        m, n = self.m, self.n
        del lists, places
        is_hot, hot_at = _among(m["hot"], self.words)
        p1 = _single(self.cw, m)[w]
        has_v, iv = _among(self.v, v)
        two, ib = _among(self.bi, v * n + w)
        hot_v, hot_v_at = is_hot[v], hot_at[v]
        alpha2, norm2 = (np.where(hot_v, m["hot_alpha"][hot_v_at], 1.0), np.where(hot_v, (m["hot_keep"] / np.maximum(m["hot_total"], 1))[hot_v_at], 1.0))
        own = has_v & ~hot_v
        alpha2[own], norm2[own] = self.alpha2[iv[own]], self.norm2[iv[own]]
        p2 = alpha2 * p1
        p2[two] = _discounted(self.bc[ib[two]], m["d2"]) * norm2[two]
        has, ic = _among(self.context, v * n + u)
        alpha3, norm3 = np.ones(len(v)), np.ones(len(v))
        alpha3[has], norm3[has] = self.alpha3[ic[has]], self.norm3[ic[has]]
        t = np.flatnonzero(hot_v)
        if len(t):
            inside, pair = _among(m["hot_pairs"], fold([self.words[u[t]], self.words[v[t]]], 2))
            t, pair = t[inside], pair[inside]
            alpha3[t], norm3[t] = m["pair_alpha"][pair], (m["pair_keep"] / np.maximum(m["pair_total"], 1))[pair]
        p = alpha3 * p2
        at = np.flatnonzero(has)
        three, it = _among(self.tri, ic[at] * n + w[at])
        p[at[three]] = _discounted(self.c[it[three]], m["d3"]) * norm3[at[three]]
        fixed, cw = np.rint(-np.log10(np.maximum(p, 1e-300)) * UNIT).astype(np.int64), self.cw[w]
        ends = np.cumsum(size)
        return [pack(_small(fixed[z - k : z]), _small(cw[z - k : z])) for z, k in zip(ends, size)]


def _bucketed(df: DataFrame, parts: int) -> tuple[DataFrame, str]:
    """df written in buckets of its bucket column, so that later readers need no shuffle, and its path; the name in the catalog goes at once."""
    spark = df.sparkSession
    name = f"mergewise_{uuid.uuid4().hex}"
    path = f"{shared_dir(spark).rstrip('/')}/{name}"
    df.write.bucketBy(parts, "bucket").option("path", path).option("compression", "none").saveAsTable(name)
    out = spark.table(name).select(*df.columns)
    out.schema  # resolved while the name exists
    spark.sql(f"DROP TABLE {name}")
    return out, path


def _table_of(rows: list, names: tuple, *kinds) -> pa.Table:
    return pa.table(_rows(rows, *kinds), names=list(names))


def _blobs(table, col: str = "data") -> list[bytes]:
    return [x.as_buffer().to_pybytes() for x in table.column(col)]


def build_tables(src: DataFrame, parts: int, names: np.ndarray, hot: np.ndarray, hot_pairs: np.ndarray, common: np.ndarray) -> tuple[DataFrame, str, dict]:
    """(the n-gram tables by bucket, their path, the global model) of the rows of src (_id, _text, _train)."""
    spark, n_buckets = src.sparkSession, len(names)
    sums = _Sums(len(hot), len(hot_pairs))
    ranks = spark.sparkContext.broadcast(common)  # at most COMMON words

    counted = src.mapInArrow(lambda it: _counted(it, names, hot, hot_pairs, ranks.value), "bucket int, data binary").repartition(parts, "bucket")

    def merge(key, table):
        rows = _stored_counts(key[0].as_py(), _blobs(table), n_buckets, hot, hot_pairs, ranks.value, sums)
        return _table_of(rows, _ASKED, pa.int32(), pa.int32(), pa.int32(), pa.binary())

    counts, counts_path = _bucketed(counted.groupBy("bucket").applyInArrow(merge, "bucket int, kind int, dest int, data binary"), parts)
    del counted
    release(spark)

    def reply(key, table):
        rows = [(b, key[0].as_py(), k, x) for b, k, x in _word_totals(list(zip(table.column("bucket").to_pylist(), _blobs(table))), len(hot), sums)]
        return _table_of(rows, ("bucket", "source", "kind", "data"), pa.int32(), pa.int32(), pa.int32(), pa.binary())

    replies = stage(counts.where("kind = 0").select("dest", "bucket", "data").groupBy("dest").applyInArrow(reply, "bucket int, source int, kind int, data binary"), "replies")
    model = global_model(sums.total(counts.where("kind = 2").select("data").unionByName(replies.where("kind = 2").select("data"))), sums, hot, hot_pairs)
    sent = spark.sparkContext.broadcast(model)  # plain arrays of a fixed size

    def tabulate(key, left, right):
        answers = list(zip(right.column("source").to_pylist(), _blobs(right)))
        rows = []
        for x in _blobs(left):
            data, low = _table(x, answers, sent.value, n_buckets)
            rows += [(key[0].as_py(), 0, data), (key[0].as_py(), 1, pack(low))]
        return _table_of(rows, ("bucket", "kind", "data"), pa.int32(), pa.int32(), pa.binary())

    made = counts.where("kind = 5").select("bucket", "data").groupBy("bucket").cogroup(replies.where("kind = 0").select("bucket", "source", "data").groupBy("bucket")).applyInArrow(tabulate, "bucket int, kind int, data binary")
    tables, path = _bucketed(made, parts)

    def add(batches):
        out = np.zeros(len(hot_pairs))
        for b in batches:
            for x in b.column("data"):
                out += unpack(x.as_buffer().to_pybytes())[0]
        return out

    low = sum_arrays(tables.where("kind = 1").select("data"), add, len(hot_pairs), np.float64)
    model["pair_keep"], model["pair_alpha"] = backoff(model["pair_total"], model["pair_used"], low)
    discard(spark, counts_path)
    return tables.where("kind = 0").select("bucket", "data"), path, model


def _share(k: int, of: int):
    """Rows of one of several shares of the documents, by a hash."""
    return F.pmod(F.xxhash64("_id", F.length("_text")), F.lit(of)) == k


def _asked(batches, names: np.ndarray, hot: np.ndarray, hot_pairs: np.ndarray, common: np.ndarray):
    """Rows (bucket, chunk, kind, data): 0 a chunk's trigrams of a bucket, 1 a chunk's documents and which trigrams they hold."""
    for chunk, s, listed in _chunks(batches, len(names), hot, hot_pairs, common):
        rows = [(int(names[k]), chunk, 0, pack(*x)) for k, _, x in listed.messages()]
        sink = pa.BufferOutputStream()
        with pa.ipc.new_stream(sink, pa.schema([("id", s.column("_id").type)])) as out:
            out.write_batch(pa.RecordBatch.from_arrays([s.column("_id")], names=["id"]))
        rows.append((int(names[int(mix(np.array([chunk], np.uint64))[0] % U64(len(names)))]), chunk, 1, pack(np.frombuffer(sink.getvalue(), np.uint8), np.asarray(s.column("_train"), np.uint8), _small(listed.size), *listed.postings())))
        yield pa.RecordBatch.from_arrays(_rows(rows, pa.int32(), pa.int64(), pa.int32(), pa.binary()), names=["bucket", "chunk", "kind", "data"])


def _scored(kinds: list, buckets: list, blobs: list, m: dict) -> list[pa.Array]:
    """The columns of a chunk's documents from its directory and all buckets' answers."""
    raw, train, size, many, doc, times = unpack(blobs[kinds.index(1)])
    ids = pa.ipc.open_stream(raw.tobytes()).read_all().column(0).combine_chunks()
    answers = [unpack(x) for _, k, x in sorted(zip(buckets, kinds, blobs)) if k == 0]
    logp, cw = np.concatenate([a[0] for a in answers]) / -UNIT, np.concatenate([a[1] for a in answers]).astype(np.int64)
    base = np.log10((cw + 1.0) / (m["tokens"] + m["types"] + 1.0))
    many, doc, times, n = many.astype(np.int64), doc.astype(np.int64), times.astype(float), len(size)
    add = lambda x: np.bincount(doc, times * np.repeat(x, many), n)
    return [ids, pa.array(train.astype(bool)), pa.array(size.astype(np.int64)), pa.array(np.rint(add(cw > 0)).astype(np.int64)), pa.array(np.full(n, m["tokens"])), pa.array(add(base)), pa.array(add(logp))]


def score_texts(df: DataFrame, id_col: str, text_col: str, train, hot_share: float | None = None) -> DataFrame:
    """id, trained, n_tokens, n_known, train_tokens, base_score and score (log10) of every row. train: the rows that are learnt from.

    hot_share: share of a sample's tokens from which a middle word or pair is spread over buckets; a quarter of a bucket's share by default.
    """
    spark = df.sparkSession
    src = df.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"), F.coalesce(train, F.lit(False)).alias("_train"))
    parts = buckets_for(df, BUCKET)
    names = _bucket_names(spark, parts)
    hot, hot_pairs, common = _sample(src, 1 / (4 * len(names)) if hot_share is None else hot_share)
    tables, _, model = build_tables(src, parts, names, hot, hot_pairs, common)
    release(spark)
    ranks = spark.sparkContext.broadcast(common)
    small = {k: model[k] for k in ("tokens", "types")}
    sent = spark.sparkContext.broadcast(model)

    def answer(key, left, right):
        kinds, chunks, blobs = left.column("kind").to_pylist(), left.column("chunk").to_pylist(), _blobs(left)
        found = iter(_Lookup(_blobs(right)[0], sent.value, ranks.value).evaluate([x for k, x in zip(kinds, blobs) if k == 0]) if 0 in kinds else ())
        rows = [(chunk, key[0].as_py(), kind, x if kind else next(found)) for kind, chunk, x in zip(kinds, chunks, blobs)]
        return _table_of(rows, ("chunk", "bucket", "kind", "data"), pa.int64(), pa.int32(), pa.int32(), pa.binary())

    cols = ("_id", "trained", "n_tokens", "n_known", "train_tokens", "base_score", "score")
    kinds = f"_id {src.schema['_id'].dataType.simpleString()}, trained boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"

    def total(key, table):
        return pa.table(_scored(table.column("kind").to_pylist(), table.column("bucket").to_pylist(), _blobs(table), small), names=list(cols))

    out = None
    for k in range(WAVES):
        share = src.where(_share(k, WAVES))
        asked = share.mapInArrow(lambda it: _asked(it, names, hot, hot_pairs, ranks.value), "bucket int, chunk long, kind int, data binary").repartition(parts, "bucket")
        answers = asked.groupBy("bucket").cogroup(tables.groupBy("bucket")).applyInArrow(answer, "chunk long, bucket int, kind int, data binary")
        scored = stage(answers.groupBy("chunk").applyInArrow(total, kinds), "scores")
        del asked, answers
        release(spark)
        out = scored if out is None else out.unionByName(scored)
    return out.withColumnRenamed("_id", id_col)


def _bucket_names(spark, parts: int) -> np.ndarray:
    """Bucket ids that Spark's hash deals to parts different partitions."""
    ids = spark.range(40 * parts + 200).select(F.col("id").cast("int").alias("i"))
    rows = ids.groupBy(F.pmod(F.hash("i"), F.lit(parts)).alias("slot")).agg(F.min("i").alias("i")).collect()
    return np.array(sorted(r["i"] for r in rows), np.int64)


def backoff(count: np.ndarray, used: np.ndarray, low: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(factor on the discounted estimates, alpha) of histories with these counts, discounted count sums and seen lower-order mass.

    A history whose counts all stay undiscounted gives up one count in count + 1, so that alpha stays positive; one never seen has alpha 1.
    """
    c = np.maximum(count, 1)
    mass = used / c
    keep = np.where(1 - mass > 1e-12, 1.0, c / (c + 1.0))
    alpha = np.where(count > 0, (1 - mass * keep) / np.maximum(1 - low, 1e-12), 1.0)
    return keep, alpha
