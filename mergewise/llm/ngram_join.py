"""N-gram Jaccard self-join by grouped prefixes.

A document is the set of its distinct word shingles. A fixed-size count sketch over the corpus orders shingles from rare to
common (any total order is exact; this one keeps candidates few). Two sets with Jaccard >= t share a shingle among their first
n - ceil(t n) + 1. Documents with identical prefix and size form a group; groups are posted under their prefix shingles;
shingles that only one group posts drop out in a streamed merge. Group pairs pass the size and position bounds, then are
expanded to members, and whole sets are compared exactly.

Links are only needed up to components, so verification runs in rounds: first each group against one pivot (the one with
which it shares most prefix shingles), then against other pivots, and last every remaining candidate pair whose ends are still in
different components. There, bins rule a group pair out only by what all members of one group use and no member of the other
does, and a pair of members by its own bins. Nothing is capped, and copies of one set are a single node throughout, so no group of
copies is paired.

Sets are nodes with numbers of their own, so ids may have any ordered type, be null or repeat. Shingles are compared as 64-bit
hashes (48 bits for candidates only). Defined cases: null or wordless texts have an empty set and link with nothing; fewer words
than the width make one shingle; rows that repeat a text share a component; a component's id is the least id in it that is not
null, and null if it has none; whole texts of any length are read; an empty table gives an empty result; only the id and text
columns are read, whatever the other columns are called.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mergewise.llm.common import U64, binary, bounded_batches, buckets_for, fold, free_name, mix, release, shingle_sets, stage, sum_arrays, text_slices
from mergewise.llm.components import components

#: Slots of the frequency sketch, and bits of the id filter: both fixed, whatever the input.
SKETCH = 1 << 18
FILTER_BITS = 1 << 22
_PERCENT = 80
SIGNATURE = tuple(f"s{i}" for i in range(8))
#: Rounds of one pivot for each shingle before all remaining candidates are compared; more rounds only save comparisons.
PIVOT_ROUNDS = 2
#: Bins that only some members of a group use (all zero for most groups, which have one member).
VARYING = tuple(f"v{i}" for i in range(8))
#: Two groups (c0, c1 and c0_, c1_: least and largest component of their members) are not wholly in one component.
PLACED = ("gid", "n", "pos", "c0", "c1", *SIGNATURE, *VARYING)
APART_SQL = "c0 <> c1_ OR c1 <> c0_"


def sketch_counts(df: DataFrame, text: str, width: int) -> np.ndarray:
    """Documents by shingle slot; a slot's count bounds its shingles' document frequency from above."""

    def count(batches):
        out = np.zeros(SKETCH, np.int64)
        for b in text_slices(batches, text):
            sets = shingle_sets(b.column(text), width)
            if sets:
                out += np.bincount((np.concatenate(sets) & U64(SKETCH - 1)).astype(np.int64), minlength=SKETCH)
        return out

    return sum_arrays(df.select(text), count, SKETCH, np.int32, 1 << 15)


def _text_hash(text_col: str):
    return F.xxhash64(F.coalesce(F.col(text_col), F.lit("")))


def prefix_length(n: int, percent: int) -> int:
    return n - (n * percent + 99) // 100 + 1


def bitmap(s: np.ndarray) -> np.ndarray:
    """One bit for each of at least 2n bins (a power of two), set where the set has a member."""
    size = max(64, 1 << int(2 * len(s) - 1).bit_length()) if len(s) else 64
    used = np.zeros(size, np.uint8)
    used[((s >> U64(24)) & U64(size - 1)).astype(np.int64)] = 1
    return np.packbits(used, bitorder="little")


def signature(s: np.ndarray) -> np.ndarray:
    """512 bins as eight longs: a coarser bitmap that join conditions can use."""
    used = np.zeros(512, np.uint8)
    used[((s >> U64(24)) & U64(511)).astype(np.int64)] = 1
    return np.packbits(used, bitorder="little").view(np.int64)


def overlap_bound(x: np.ndarray, nx: int, y: np.ndarray, ny: int) -> int:
    """The most members that sets with these bitmaps and sizes can share: a bin used by one set only holds a member that the other lacks."""
    while len(x) > len(y):
        x = x[: len(x) // 2] | x[len(x) // 2 :]
    while len(y) > len(x):
        y = y[: len(y) // 2] | y[len(y) // 2 :]
    return min(nx - int(np.bitwise_count(x & ~y).sum()), ny - int(np.bitwise_count(y & ~x).sum()))


def _fingerprint(s: np.ndarray) -> np.ndarray:
    """128 bits of a whole set."""
    with np.errstate(over="ignore"):
        return np.array([mix(s).sum(dtype=U64), mix(s ^ U64(0xABCDEF)).sum(dtype=U64)])


def prefix_table(df: DataFrame, id_col: str, text_col: str, width: int, percent: int) -> DataFrame:
    """_id, tfp (hash of the text), n, fp (of the whole set), prefix_fp, prefix (48-bit shingles in global order), bits (which of 2n or more bins the set uses), s0..s7 (the same for 512 bins)."""
    bounded_batches(df.sparkSession)
    src = df.select(F.col(id_col).alias("_id"), _text_hash(text_col).alias("tfp"), F.col(text_col).alias("_text"))
    order = src.sparkSession.sparkContext.broadcast(np.minimum(sketch_counts(src, "_text", width), np.iinfo(np.int32).max).astype(np.int32))

    def run(batches):
        rank = order.value
        for b in text_slices(batches, "_text"):
            n, fps, pfps, prefixes, bins, sigs = [], [], [], [], [], []
            for s in shingle_sets(b.column("_text"), width):
                k = prefix_length(len(s), percent) if len(s) else 0
                first = s[np.argsort(rank[(s & U64(SKETCH - 1)).astype(np.int64)], kind="stable")[:k]]
                n.append(len(s))
                fps.append(_fingerprint(s))
                with np.errstate(over="ignore"):
                    pfps.append(np.array([mix(first).sum(dtype=U64), mix(first ^ U64(0xFEDCBA)).sum(dtype=U64)]))
                bins.append(bitmap(s))
                sigs.append(signature(s))
                prefixes.append(np.ascontiguousarray((first >> U64(16)).view(np.uint8).reshape(-1, 8)[:, :6]))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(n, pa.int32()), binary(fps), binary(pfps), binary(prefixes), binary(bins), *(pa.array(c) for c in np.array(sigs).reshape(-1, 8).T)], names=["_id", "tfp", "n", "fp", "prefix_fp", "prefix", "bits", *SIGNATURE])

    return stage(src.mapInArrow(run, f"_id {src.schema['_id'].dataType.simpleString()}, tfp long, n int, fp binary, prefix_fp binary, prefix binary, bits binary, {', '.join(c + ' long' for c in SIGNATURE)}"), "prefixes")


def shared_postings(groups: DataFrame, n_buckets: int) -> DataFrame:
    """(token, gid, n, pos) of every prefix shingle that at least two groups post. Postings travel packed by token bucket."""

    def pack(batches):
        for b in batches:
            gid = np.asarray(b.column("gid"), np.int64)
            n = np.asarray(b.column("n"), np.int32)
            raw = [np.frombuffer(v.as_buffer(), np.uint8).reshape(-1, 6) for v in b.column("prefix")]
            size = np.array([len(x) for x in raw])
            wide = np.zeros((int(size.sum()), 8), np.uint8)
            wide[:, :6] = np.concatenate(raw) if len(raw) else 0
            token = wide.view(np.uint64).ravel()
            owner = np.repeat(np.arange(len(size), dtype=np.uint16 if len(size) < 65536 else np.uint32), size)
            pos = np.arange(len(token)) - np.repeat(np.cumsum(size) - size, size)
            bucket = (mix(token) % U64(n_buckets)).astype(np.int32)
            by = np.argsort(bucket, kind="stable")
            cuts = np.searchsorted(bucket[by], np.arange(n_buckets + 1))
            rows = []
            for k in np.flatnonzero(np.diff(cuts)):
                at = by[cuts[k] : cuts[k + 1]]
                own, inv = np.unique(owner[at], return_inverse=True)
                rows.append((int(k), wide[at, :6].tobytes(), inv.astype(np.uint32).tobytes(), pos[at].astype(np.uint32).tobytes(), gid[own].tobytes(), n[own].tobytes()))
            cols = list(zip(*rows)) if rows else [[]] * 6
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int32()), *(pa.array(c, pa.binary()) for c in cols[1:])], names=["bucket", "token", "own", "pos", "gid", "n"])

    def merge(batches):
        seen = None  # one posting of each token so far, by token; sent: whether it has gone out
        held, waiting = [], 0

        def flush():
            nonlocal seen, held, waiting
            if not held:
                return None
            token, gid, n, pos = (np.concatenate([h[i] for h in held]) for i in range(4))
            fresh = np.ones(len(token), bool)
            sent = np.zeros(len(token), bool)
            if seen is not None:
                token, gid, n, pos = (np.concatenate([s, x]) for s, x in zip(seen[:4], (token, gid, n, pos)))
                fresh, sent = np.concatenate([np.zeros(len(seen[0]), bool), fresh]), np.concatenate([seen[4], sent])
            by = np.lexsort((fresh, token))
            token, gid, n, pos, sent = token[by], gid[by], n[by], pos[by], sent[by]
            head = np.concatenate([[True], token[1:] != token[:-1]])
            many = np.diff(np.append(np.flatnonzero(head), len(token)))
            shared = np.repeat(many > 1, many)
            out = shared & ~sent
            seen = (token[head], gid[head], n[head], pos[head], sent[head] | (many > 1))
            held, waiting = [], 0
            return pa.RecordBatch.from_arrays([pa.array(token[out].view(np.int64)), pa.array(gid[out]), pa.array(n[out]), pa.array(pos[out])], names=["token", "gid", "n", "pos"]) if out.any() else None

        for b in batches:
            for t, own, pos, gid, n in zip(*(b.column(c) for c in ("token", "own", "pos", "gid", "n"))):
                raw = np.frombuffer(t.as_buffer(), np.uint8).reshape(-1, 6)
                wide = np.zeros((len(raw), 8), np.uint8)
                wide[:, :6] = raw
                o = np.frombuffer(own.as_buffer(), np.uint32)
                held.append((wide.view(np.uint64).ravel(), np.frombuffer(gid.as_buffer(), np.int64)[o], np.frombuffer(n.as_buffer(), np.int32)[o], np.frombuffer(pos.as_buffer(), np.uint32).astype(np.int32)))
                waiting += len(o)
                if waiting >= max(1 << 20, 0 if seen is None else len(seen[0]) // 2):
                    r = flush()
                    if r is not None:
                        yield r
        r = flush()
        if r is not None:
            yield r

    packed = groups.mapInArrow(pack, "bucket int, token binary, own binary, pos binary, gid binary, n binary")
    return stage(packed.repartitionById(n_buckets, F.col("bucket")).mapInArrow(merge, "token long, gid long, n int, pos int"), "postings")


def _hash_filter(hashes: DataFrame, name: str):
    """A condition on a hash column that all of hashes pass and few others do: a fixed-size bitmap, looked up on the hashes alone."""
    at = lambda c: F.pmod(c, F.lit(FILTER_BITS))
    rows = hashes.select(at(F.col(name)).alias("h")).groupBy(F.floor(F.col("h") / 64).cast("int").alias("w")).agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), (F.col("h") % 64).cast("int"))).alias("bits")).collect()
    table = np.zeros(FILTER_BITS // 64, np.int64)
    for r in rows:
        table[r["w"]] = r["bits"]
    sent = hashes.sparkSession.sparkContext.broadcast(np.unpackbits(table.view(np.uint8), bitorder="little").astype(bool))

    @F.pandas_udf("boolean")
    def passes(h: pd.Series) -> pd.Series:
        return pd.Series(sent.value[h.to_numpy()])

    return lambda c: passes(at(c))


def _needed(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    """(rep, tfp, fp) of the nodes that some pair names."""
    ids = pairs.select(F.explode(F.array("a", "b")).alias("rep")).distinct()
    return stage(classes.select("rep", "tfp", "fp").join(ids, "rep"), "needed")


def _compared(pairs: DataFrame, table: DataFrame, cols: list[str], keep) -> DataFrame:
    """pairs whose two rows of table (by rep) pass keep(values of a, values of b)."""
    side = lambda e: table.select(F.col("rep").alias(e), *(F.col(c).alias(c + e) for c in cols))
    two = pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", *(c + e for e in "ab" for c in cols))

    def run(batches):
        for batch in batches:
            values = [[batch.column(c + e) for c in cols] for e in "ab"]
            ok = [keep(x, y) for x, y in zip(zip(*values[0]), zip(*values[1]))]
            yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b")], names=["a", "b"]).filter(pa.array(ok, pa.bool_()))

    return two.mapInArrow(run, "a long, b long")


def verify(pairs: DataFrame, classes: DataFrame, table: DataFrame, df: DataFrame, text_col: str, width: int, percent: int) -> DataFrame:
    """The pairs (a, b) of nodes whose whole sets have Jaccard >= percent / 100; bitmaps rule most others out before whole sets are moved.

    Rows that no pair names mostly fail a fixed-size filter before anything is shuffled; copies of a text become one row in each task.
    """

    def possible(x, y):
        nx, ny = x[0].as_py(), y[0].as_py()
        return overlap_bound(np.frombuffer(x[1].as_buffer(), np.uint8), nx, np.frombuffer(y[1].as_buffer(), np.uint8), ny) * (100 + percent) >= percent * (nx + ny)

    def similar(x, y):
        p, q = np.frombuffer(x[0].as_buffer(), U64), np.frombuffer(y[0].as_buffer(), U64)
        both = len(np.intersect1d(p, q, assume_unique=True))
        return 100 * both >= percent * (len(p) + len(q) - both)

    def sets(batches):
        for b in text_slices(batches, "_text"):
            found = shingle_sets(b.column("_text"), width)
            yield pa.RecordBatch.from_arrays([b.column(0), binary([_fingerprint(x) for x in found]), binary(found)], names=["tfp", "fp", "s"])

    needed = _needed(pairs, classes)
    marks = table.select("tfp", "fp", "n", "bits").where(_hash_filter(needed, "tfp")(F.col("tfp"))).dropDuplicates(["tfp", "fp"]).join(needed, ["tfp", "fp"])
    close = stage(_compared(pairs, marks, ["n", "bits"], possible), "close")
    needed = _needed(close, classes)
    src = df.select(_text_hash(text_col).alias("tfp"), F.col(text_col).alias("_text")).where(_hash_filter(needed, "tfp")(F.col("tfp"))).dropDuplicates(["tfp", "_text"])
    whole = stage(src.mapInArrow(sets, "tfp long, fp binary, s binary").join(needed, ["tfp", "fp"]).select("rep", "s").dropDuplicates(["rep"]), "sets")
    return stage(_compared(close, whole, ["s"], similar), "links")


def _ordered(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))


def _place(posts: DataFrame, members: DataFrame, comps: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(members with their component, each group's least and largest component, postings with these and the bins that all and only some members use)."""
    labelled = stage(members.join(comps, F.col("rep") == F.col("id"), "left").select("rep", "gid", "n", F.coalesce("comp", "rep").alias("comp"), *SIGNATURE), "labelled")
    marks = [f(c).alias(a) for c, v in zip(SIGNATURE, VARYING) for f, a in ((F.bit_and, c), (lambda x: F.bit_or(x).bitwiseXOR(F.bit_and(x)), v))]
    spread = labelled.groupBy("gid").agg(F.min("comp").alias("c0"), F.max("comp").alias("c1"), *marks)
    return labelled, spread, stage(posts.join(spread, "gid"), "placed")


def classified(df: DataFrame, id_col: str, text_col: str, width: int, percent: int) -> DataFrame:
    """_id, tfp, n, comp (number of the component; null without words) and least (its least id) of every row."""
    table = prefix_table(df, id_col, text_col, width, percent)
    full = table.where("n > 0")
    # nodes are numbered as they are written, so that every later reader sees the same numbers
    classes = full.groupBy("fp").agg(F.min("_id").alias("least"), F.min("tfp").alias("tfp"), F.first("n").alias("n"), F.first("prefix_fp").alias("prefix_fp"), *(F.first(c).alias(c) for c in SIGNATURE))
    classes = stage(classes.withColumn("rep", F.monotonically_increasing_id()), "classes")
    named = stage(classes.groupBy("prefix_fp", "n").agg(F.min("rep").alias("gid")), "groups")
    groups = full.groupBy("prefix_fp", "n").agg(F.first("prefix").alias("prefix")).join(named, ["prefix_fp", "n"])
    posts = shared_postings(groups.select("gid", "n", "prefix"), buckets_for(df, 16 << 20))
    release(df.sparkSession)
    members = stage(classes.join(named, ["prefix_fp", "n"]).select("rep", "gid", "n", *SIGNATURE), "members")
    # size bound, and what can still follow the first shared shingle, against the overlap that the threshold asks for
    close = lambda x, y, i, j: (
        (F.col(x) * 100 >= F.col(y) * percent) & (F.col(y) * 100 >= F.col(x) * percent)
        & ((F.least(F.col(x) - F.col(i), F.col(y) - F.col(j))) * (100 + percent) >= (F.col(x) + F.col(y)) * percent)
    )
    # members that a bin shows to be missing on the other side cannot be shared; of groups, bins of all members on one side and of none on the other
    count = lambda bins: reduce(lambda p, q: p + q, [F.bit_count(b) for b in bins])
    lacking = lambda a, b: count(F.col(f"{c}{a}").bitwiseAND(F.bitwise_not(F.col(f"{c}{b}"))) for c in SIGNATURE)
    lacked = lambda a, b: count(F.col(f"{c}{a}").bitwiseAND(F.bitwise_not(F.col(f"{c}{b}").bitwiseOR(F.col(f"{v}{b}")))) for c, v in zip(SIGNATURE, VARYING))
    able = lambda x, y, less: (F.least(F.col(x) - less("", "_"), F.col(y) - less("_", "")) * (100 + percent) >= (F.col(x) + F.col(y)) * percent)
    # round 1: one pivot for each group, and each group's members against the group's first. A token's pivot is the group that shares most of its
    # prefix with others: copies put shingles of their own changes first, the text that they were made from does not
    degree = posts.groupBy("gid").agg(F.count(F.lit(1)).alias("degree"))
    chosen = posts.join(degree, "gid").groupBy("token").agg(F.max_by(F.struct("gid", "n", "pos"), F.struct("degree", -F.col("gid"))).alias("p"))
    pivot = stage(chosen.select("token", F.col("p.gid").alias("pg"), F.col("p.n").alias("pn"), F.col("p.pos").alias("pp")), "pivots")
    star = posts.join(pivot, "token").where((F.col("gid") != F.col("pg")) & close("n", "pn", "pos", "pp"))
    best = star.groupBy("gid", "pg").count().groupBy("gid").agg(F.max_by("pg", F.struct("count", -F.col("pg"))).alias("b"))
    tried = stage(best.select(F.col("gid").alias("a"), "b").unionByName(members.where("rep <> gid").select(F.col("rep").alias("a"), F.col("gid").alias("b"))), "pairs")
    links = verify(tried, classes, table, df, text_col, width, percent)
    comps = stage(components(links), "comps")
    # further rounds: every posting against another pivot of its shingle, where the two are still apart; linear in the postings
    for seed in range(1, PIVOT_ROUNDS):
        release(df.sparkSession)
        labelled, spread, placed = _place(posts, members, comps)
        chosen = placed.groupBy("token").agg(F.max_by(F.struct(*PLACED), F.xxhash64("gid", F.lit(seed))).alias("p"))
        chosen = stage(chosen.select("token", *(F.col(f"p.{c}").alias(f"{c}_") for c in PLACED)), "pivots")
        star = placed.join(chosen, "token").where((F.col("gid") != F.col("gid_")) & F.expr(APART_SQL) & close("n", "n_", "pos", "pos_") & able("n", "n_", lacked))
        fresh = star.select(F.least("gid", "gid_").alias("a"), F.greatest("gid", "gid_").alias("b")).distinct().join(_ordered(tried), ["a", "b"], "left_anti")
        fresh = stage(fresh, "pairs")
        tried = stage(tried.unionByName(fresh), "tried")
        comps = stage(components(comps.select(F.col("id").alias("a"), F.col("comp").alias("b")).unionByName(verify(fresh, classes, table, df, text_col, width, percent))), "comps")
    release(df.sparkSession)
    # last round: all candidates across components
    labelled, spread, placed = _place(posts, members, comps)
    open_tokens = placed.groupBy("token").agg(F.min("c0").alias("t0"), F.max("c1").alias("t1")).where("t0 <> t1").select("token")
    placed = stage(placed.join(open_tokens, "token", "left_semi"), "open")
    other = placed.select("token", *(F.col(c).alias(f"{c}_") for c in PLACED))
    across = placed.join(other, "token").where((F.col("gid") < F.col("gid_")) & F.expr(APART_SQL) & close("n", "n_", "pos", "pos_") & able("n", "n_", lacked)).select(F.col("gid").alias("g"), F.col("gid_").alias("h")).distinct()
    inside = spread.where("c0 <> c1").select(F.col("gid").alias("g"), F.col("gid").alias("h"))
    left = labelled.select(F.col("gid").alias("g"), F.col("rep").alias("x"), F.col("comp").alias("cx"), "n", *SIGNATURE)
    right = labelled.select(F.col("gid").alias("h"), F.col("rep").alias("y"), F.col("comp").alias("cy"), F.col("n").alias("n_"), *(F.col(c).alias(f"{c}_") for c in SIGNATURE))
    rest = across.unionByName(inside).join(left, "g").join(right, "h").where((F.col("cx") != F.col("cy")) & able("n", "n_", lacking)).select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
    rest = stage(rest.join(_ordered(tried), ["a", "b"], "left_anti"), "pairs")
    more = verify(rest, classes, table, df, text_col, width, percent)
    final = components(comps.select(F.col("id").alias("a"), F.col("comp").alias("b")).unionByName(more))
    placed = classes.join(final, F.col("rep") == F.col("id"), "left").select("fp", F.coalesce("comp", "rep").alias("comp"), "least")
    least = placed.groupBy("comp").agg(F.min("least").alias("least"))
    by_set = stage(placed.select(F.col("fp").alias("_cfp"), "comp").join(least, "comp"), "sets")
    return table.select("_id", "tfp", "n", "fp").join(by_set, F.col("fp") == F.col("_cfp"), "left").select("_id", "tfp", "n", "comp", F.when(F.col("comp").isNull(), F.col("_id")).otherwise(F.col("least")).alias("least"))


def similar_components(df: DataFrame, id_col: str, text_col: str, width: int = 5, percent: int = _PERCENT) -> DataFrame:
    """id, n_shingles and component_id (the least id reachable by links) of every row."""
    out = classified(df, id_col, text_col, width, percent)
    return out.select(F.col("_id").alias(id_col), F.col("n").cast("long").alias("n_shingles"), F.col("least").alias("component_id"))


def keep_one_of_each(df: DataFrame, id_col: str, text_col: str, width: int = 5, percent: int = _PERCENT) -> DataFrame:
    """df with one row of each component: the least id (null ids come last), then the least hash of the text; of rows equal in both, the least in all
    columns. Rows without words link with nothing and all stay. All columns stay; they must have an order."""
    found = classified(df, id_col, text_col, width, percent).where("comp is not null")
    same = found.groupBy("comp", "_id", "tfp").agg(F.count(F.lit(1)).alias("same"))
    first = same.groupBy("comp").agg(F.min(F.struct(F.col("_id").isNull().alias("null"), "_id", "tfp", "same")).alias("f"))
    key, own, many = (free_name(df, c) for c in ("_kept", "_kept_hash", "_kept_rows"))
    kept = stage(first.select(F.col("f._id").alias(key), F.col("f.tfp").alias(own), F.col("f.same").alias(many)), "kept")
    wordless = F.col(text_col).isNull() | ~F.col(text_col).rlike(r"[^\x20\x09-\x0D]")
    on = F.col(id_col).eqNullSafe(F.col(key)) & (_text_hash(text_col) == F.col(own))
    rows = df.where(~wordless)
    out = df.where(wordless).unionByName(rows.join(kept.where(F.col(many) == 1), on, "left_semi"))
    repeated = kept.where(F.col(many) > 1)
    if repeated.isEmpty():
        return out
    again = rows.join(repeated, on).groupBy(key, own).agg(F.min(F.struct(*(F.col(c) for c in df.columns))).alias("r"))
    return out.unionByName(again.select(*(F.col("r").getField(c).alias(c) for c in df.columns)))
