"""Pairs of vectors within an L2 distance, compared block by block.

The mean direction is a 1-Lipschitz projection, so two vectors within reach lie in bins of it that are near each other. Neighbouring bins are put
together into blocks of bounded size, and bins of more rows are dealt to several blocks, so that no task holds more than two blocks however the
vectors lie. Each pair of near blocks meets once: a matrix product leaves the pairs that may be within reach, with a margin for
its rounding, and these are decided by the distance itself, summed in double precision in the order of the components.

Defined cases: vectors that are null or hold null or non-finite components are near none, nor are vectors of different length; empty vectors have distance 0.
"""

from __future__ import annotations

from math import inf, isfinite, isqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Bytes of a block's vectors as doubles, and rows that a block may always have.
BLOCK_BYTES, BLOCK_ROWS = 8 << 20, 1024
#: Pairs of blocks for each core, where blocks that large fit.
WAVES = 4
#: Bins in each reach, and bins in all.
FINE, MAX_BINS = 4, 1 << 16
#: Pairs compared in one product, and pairs decided or returned at a time.
CELLS, PAIRS = 1 << 21, 1 << 14


def matrices(vectors: pa.Array) -> list[tuple[np.ndarray, np.ndarray]]:
    """(places, matrix in doubles) for each length of the vectors."""
    sizes = np.asarray(vectors.value_lengths(), np.int64)
    out = []
    for n in np.unique(sizes):
        at = np.flatnonzero(sizes == n)
        flat = (vectors if len(at) == len(sizes) else vectors.take(pa.array(at))).flatten()
        out.append((at, np.asarray(flat.cast(pa.float64())).reshape(len(at), n)))
    return out


def near_pairs(x: np.ndarray, y: np.ndarray, distance: float):
    """(rows of x, rows of y, distances) of the pairs within distance, at most PAIRS at a time."""
    n, d2 = x.shape[1], distance * distance
    with np.errstate(over="ignore", invalid="ignore"):
        xx, yy = np.einsum("ij,ij->i", x, x), np.einsum("ij,ij->i", y, y)
        top = float(xx.max(initial=0.0) + yy.max(initial=0.0))
        slack = lambda kind: 8 * (n + 8) * float(np.finfo(kind).eps) * top
        kind = np.float32 if d2 > 1e-20 and max(top, d2) < 1e30 and slack(np.float32) <= d2 / 100 else np.float64
        limit = d2 + slack(kind)
        lhs = np.column_stack([-2 * x, xx, np.ones(len(x))]).astype(kind)
        rhs = np.column_stack([y, np.ones(len(y)), yy]).astype(kind).T
        step = max(1, CELLS // max(1, len(y)))
        for a in range(0, len(x), step):
            maybe = np.flatnonzero(~(lhs[a : a + step] @ rhs > limit))  # an overflow is decided below
            for c in range(0, len(maybe), PAIRS):
                p, q = np.divmod(maybe[c : c + PAIRS], len(y))
                p += a
                gap = (x[p] - y[q]).T
                total = np.zeros(len(p))
                for g in gap:
                    total += g * g
                total = np.sqrt(total)
                good = total <= distance
                if good.any():
                    yield p[good], q[good], total[good]


def _joined(batches, distance: float, names: list[str]):
    """Batches of pairs from rows sorted by pair of blocks (_l, _r) and side: the left block is held, right rows pass by."""
    key, held, left = None, [], None
    for batch in batches:
        l, r, side = (np.asarray(batch.column(c), np.int64) for c in ("_l", "_r", "_side"))  # noqa: E741
        cuts = np.flatnonzero(np.diff(l) | np.diff(r) | np.diff(side)) + 1
        for a, b in zip([0, *cuts.tolist()], [*cuts.tolist(), len(l)]):
            if b == a:
                continue
            if key != (l[a], r[a]):
                key, held, left = (l[a], r[a]), [], None
            if side[a] == 0:
                held.append(batch.column("_a").slice(a, b - a))
            elif held:
                if left is None:
                    rows = pa.concat_arrays(held)
                    left = rows, matrices(rows.field(0))
                other = batch.column("_b").slice(a, b - a)
                for at, x in left[1]:
                    for to, y in matrices(other.field(0)):
                        if x.shape[1] != y.shape[1]:
                            continue
                        for p, q, d in near_pairs(x, y, distance):
                            p, q = pa.array(at[p]), pa.array(to[q])
                            cols = [left[0].field(i).take(p) for i in range(1, left[0].type.num_fields)] + [other.field(i).take(q) for i in range(1, other.type.num_fields)]
                            yield pa.RecordBatch.from_arrays([*cols, pa.array(d)], names=names)


def _units(bins: np.ndarray, rows: np.ndarray, block: int, span: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """First bin, last bin and number of blocks of runs of at most block rows and span bins; bins of more rows are runs of several blocks."""
    runs: list[list[int]] = []
    for x, n in zip(bins.tolist(), rows.tolist()):
        if runs and runs[-1][2] + n <= block and x - runs[-1][0] < span:
            runs[-1][1:] = [x, runs[-1][2] + n]
        else:
            runs.append([x, x, n])
    first, last, n = np.array(runs, np.int64).reshape(-1, 3).T
    return first, last, -(-n // block)


def _table(own: tuple, other: tuple, bins: np.ndarray, reach: int) -> list[tuple[int, int, int, int, int]]:
    """(bin, its first block, its blocks, first and last block of the other side within reach) of the bins with partners."""
    first, last, blocks = own
    start = np.concatenate([[0], np.cumsum(blocks)])
    theirs = np.concatenate([[0], np.cumsum(other[2])])
    lo = theirs[np.searchsorted(other[1], first - reach)]
    hi = theirs[np.searchsorted(other[0], last + reach, side="right")] - 1
    unit = np.searchsorted(last, bins)
    return [(int(x), int(start[u]), int(blocks[u]), int(lo[u]), int(hi[u])) for x, u in zip(bins, unit) if lo[u] <= hi[u]]


def vector_join(left: DataFrame, right: DataFrame, a: str, b: str, distance: float, vectors: bool = True) -> DataFrame:
    """Rows of left and right whose vectors a and b lie within distance, and distance. vectors: whether the result has a and b too."""
    names = [c for c in (*left.columns, *right.columns) if vectors or c not in (a, b)]
    if len({c.lower() for c in (*left.columns, *right.columns, "distance")}) <= len(left.columns) + len(right.columns):
        raise ValueError("columns of both sides must differ, and none may be called distance")
    spark = left.sparkSession

    def side(df: DataFrame, v: str) -> DataFrame:
        df = df.where(F.col(v).isNotNull() & F.forall(v, lambda x: x.isNotNull() & (F.abs(x.cast("double")) < inf)))
        along = F.aggregate(v, F.lit(0.0), lambda s, x: s + x.cast("double")) / F.sqrt(F.greatest(F.size(v), F.lit(1)).cast("double"))
        return df.select(along.alias("_p"), F.struct(F.col(v).alias("v"), *(F.col(c).alias(f"c{i}") for i, c in enumerate(df.columns) if c in names)).alias("_row"))

    sides = side(left, a), side(right, b)
    norm = F.sqrt(F.aggregate("_row.v", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")))
    of = F.min("_p").alias("lo"), F.max("_p").alias("hi"), F.max(norm).alias("norm"), F.max(F.size("_row.v")).alias("size"), F.count(F.lit(1)).alias("n")
    found = [x.agg(*of).first() for x in sides]
    if not all(f["n"] for f in found):
        kinds = left.select(*(c for c in left.columns if c in names)).schema.fields + right.select(*(c for c in right.columns if c in names)).schema.fields
        return spark.createDataFrame([], T.StructType([*kinds, T.StructField("distance", T.DoubleType())]))
    size = max(1, *(f["size"] for f in found))
    lo, hi = min(f["lo"] for f in found), max(f["hi"] for f in found)
    slip = 4 * (size + 4) * 2.3e-16 * max(f["norm"] for f in found)  # what rounding may move a projection
    if isfinite(hi - lo) and isfinite(slip):
        width = max(distance / FINE, (hi - lo) / MAX_BINS) or 1.0
        reach, place = int((distance + slip) // width) + 2 if (distance + slip) / width < MAX_BINS else MAX_BINS + 2, F.floor((F.col("_p") - lo) / width).cast("int")
    else:
        reach, place = 1, F.lit(0)
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    block = max(1, min(BLOCK_BYTES // (8 * size), max(BLOCK_ROWS, isqrt(found[0]["n"] * found[1]["n"] // (WAVES * spark.sparkContext.defaultParallelism)))))
    sides = [x.withColumn("_bin", place) for x in sides]
    counts = [np.array(sorted(map(tuple, x.groupBy("_bin").count().collect())), np.int64).T for x in sides]
    units = [_units(*c, block, reach) for c in counts]

    def sent(i: int, own: str, other: str) -> DataFrame:
        table = spark.createDataFrame(_table(units[i], units[1 - i], counts[i][0], reach), "_bin int, _first int, _blocks int, _from int, _to int")
        mine = (F.col("_first") + F.pmod(F.xxhash64("_row"), F.col("_blocks"))).cast("int")
        rows = sides[i].join(F.broadcast(table), "_bin")
        return rows.select(mine.alias(own), F.explode(F.sequence("_from", "_to")).alias(other), F.lit(i).alias("_side"), F.col("_row").alias("_b" if i else "_a"))

    both = sent(0, "_l", "_r").unionByName(sent(1, "_r", "_l"), allowMissingColumns=True)
    fields = [x.schema[c] for x in (left, right) for c in x.columns if c in names]
    out = T.StructType([*(T.StructField(f.name, f.dataType) for f in fields), T.StructField("distance", T.DoubleType())])
    heads = [*names, "distance"]
    return both.repartition(tasks, "_l", "_r").sortWithinPartitions("_l", "_r", "_side").mapInArrow(lambda batches: _joined(batches, distance, heads), out)
