"""Embedding near-duplicates by hashing to the E8 lattice.

Unit vectors go through TABLES random projections to eight dimensions, scaled, and each image is decoded to its nearest E8
point (the better of the nearest points of D8 and of D8 shifted by one half). Vectors of one label that share a cell of some
table, or whose probes (the PROBES nearest neighbouring cells, among the 240 shortest lattice vectors) reach the other's cell,
are candidates; whole vectors are then compared by cosine in double precision. Exact copies are one node with a count, so they
are never paired with each other. Cells travel packed, by bucket of cells, six bytes a cell and two to four for its node; equal cells of
a bucket meet in sorted arrays and pairs leave in blocks.

Defined cases: vectors that are null, empty, zero or hold null or non-finite components, and rows without a label, link with
nothing and keep themselves; labels are compared exactly; vectors of different lengths are not compared; ids may have any ordered type.
Rows that repeat an id with the same vector count once; an id with several vectors joins their components, and each row counts its own
vector's links. Rows with a null id are vectors of their own: they link, count and are kept if no other id is in their component, whose id is
the least that is not null. An empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mergewise.llm.common import U64, buckets_for, fold, mix, stage
from mergewise.llm.components import components

TABLES = 12
PROBES = 12
#: Projected length of a unit vector's typical component over the lattice's scale; larger means smaller cells.
SCALE = 1.15
#: Candidate pairs that leave a bucket at a time, and vectors hashed at a time.
BLOCK, ROWS = 1 << 18, 4096


def e8_decode(x: np.ndarray) -> np.ndarray:
    """Nearest E8 points of the rows of x, as twice the coordinates (integers)."""

    def d8(y):
        near = np.rint(y)
        err = y - near
        odd = near.sum(axis=1).astype(np.int64) % 2 != 0
        worst = np.abs(err).argmax(axis=1)
        rows = np.flatnonzero(odd)
        near[rows, worst[rows]] += np.where(err[rows, worst[rows]] >= 0, 1.0, -1.0)
        return near

    a, b = d8(x), d8(x - 0.5) + 0.5
    closer = ((x - a) ** 2).sum(axis=1) <= ((x - b) ** 2).sum(axis=1)
    return np.rint(2 * np.where(closer[:, None], a, b)).astype(np.int64)


def shortest_vectors() -> np.ndarray:
    """The 240 shortest E8 vectors, as twice the coordinates."""
    out = []
    for i, j in itertools.combinations(range(8), 2):
        for s, t in itertools.product((-2, 2), repeat=2):
            v = [0] * 8
            v[i], v[j] = s, t
            out.append(v)
    out += [list(v) for v in itertools.product((-1, 1), repeat=8) if v.count(-1) % 2 == 0]
    return np.array(out, np.int64)


def projection(table: int, dims: int) -> np.ndarray:
    return np.random.default_rng([table, dims, 8]).standard_normal((dims, 8))


def cells(unit: np.ndarray, table: int, probes: int, scale: float) -> tuple[np.ndarray, np.ndarray]:
    """(own cells, probed cells by row): 64-bit keys of lattice points."""
    x = unit @ projection(table, unit.shape[1]) * scale
    own = e8_decode(x)
    key = lambda p: fold([p[..., i].astype(np.uint64).ravel() for i in range(8)], table).reshape(p.shape[:-1])
    short = shortest_vectors()
    reach = (x - own / 2) @ (short / 2).T
    best = np.argpartition(-reach, probes - 1, axis=1)[:, :probes] if probes else np.zeros((len(x), 0), int)
    return key(own), key(own[:, None, :] + short[best])


def matrices(column: pa.Array) -> list[tuple[np.ndarray, np.ndarray]]:
    """(rows, matrix) of a column of packed doubles or of lists of doubles, for each length that occurs; nulls are left out, null components are not numbers."""
    packed = pa.types.is_binary(column.type)
    size = pc.fill_null(pc.binary_length(column) if packed else pc.list_value_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64) // (8 if packed else 1)
    out = []
    for n in np.unique(size[size > 0]).tolist():
        at = np.flatnonzero(size == n)
        rows = column.take(pa.array(at))
        if packed:
            first, last = np.frombuffer(rows.buffers()[1], np.int32)[[rows.offset, rows.offset + len(rows)]]
            flat = np.frombuffer(rows.buffers()[2], np.uint8)[first:last].view(np.float64)
        else:
            flat = pc.fill_null(rows.flatten(), float("nan")).to_numpy(zero_copy_only=False)
        out.append((at, flat.reshape(len(at), n)))
    return out


def unit_table(df: DataFrame, id_col: str, vec_col: str, label_col: str) -> DataFrame:
    """_id, label, unit (packed doubles; null for vectors that link with nothing)."""
    src = df.select(F.col(id_col).alias("_id"), F.col(label_col).cast("string").alias("label"), F.col(vec_col).cast("array<double>").alias("v"))

    def run(batches):
        for b in batches:
            units: list = [None] * b.num_rows
            labelled = b.column("label").is_valid().to_numpy(zero_copy_only=False)
            for at, x in matrices(b.column("v")):
                top = np.abs(x).max(axis=1)
                good = np.isfinite(x).all(axis=1) & (top > 0) & labelled[at]
                unit = x[good] / top[good, None]
                unit /= np.sqrt((unit * unit).sum(axis=1))[:, None]
                for i, u in zip(at[good].tolist(), unit):
                    units[i] = u.tobytes()
            yield pa.RecordBatch.from_arrays([b.column("_id"), b.column("label"), pa.array(units, pa.binary())], names=["_id", "label", "unit"])

    return src.mapInArrow(run, f"_id {src.schema['_id'].dataType.simpleString()}, label string, unit binary")


def candidate_pairs(nodes: DataFrame, tables: int, probes: int, scale: float, n_buckets: int) -> DataFrame:
    """Distinct (a, b) of nodes (node, label_hash, unit) with a < b of which one's own or probed cell is a cell of the other."""

    def hashed(batches):
        for batch in batches:
            for a in range(0, batch.num_rows, ROWS):
                b = batch.slice(a, ROWS)
                label, node = np.asarray(b.column("label_hash"), np.int64).view(np.uint64), np.asarray(b.column("node"), np.int64)
                keys, owners, homes = [], [], []
                for at, x in matrices(b.column("unit")):
                    salt = fold([label[at], np.full(len(at), U64(x.shape[1]))], 7)
                    for t in range(tables):
                        own, near = cells(x, t, probes, scale)
                        keys += [fold([own, salt], 1), fold([near.ravel(), np.repeat(salt, probes)], 1)]
                        owners += [at, np.repeat(at, probes)]
                        homes += [np.ones(len(own), bool), np.zeros(near.size, bool)]
                if not keys:
                    continue
                key, owner, home = np.concatenate(keys), np.concatenate(owners), np.concatenate(homes)
                bucket = (mix(key ^ U64(0x33)) % U64(n_buckets)).astype(np.int64)
                by = np.lexsort((~home, bucket))
                key, owner, home, bucket = key[by], owner[by], home[by], bucket[by]
                cuts = np.searchsorted(bucket, np.arange(n_buckets + 1))
                rows = []
                for k in np.flatnonzero(np.diff(cuts)):
                    s = slice(cuts[k], cuts[k + 1])
                    used, place = np.unique(owner[s], return_inverse=True)
                    six = np.ascontiguousarray(key[s].view(np.uint8).reshape(-1, 8)[:, :6])
                    rows.append((int(k), int(home[s].sum()), six.tobytes(), place.astype(np.uint16).tobytes(), node[used].tobytes()))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int32(), pa.int64(), pa.binary(), pa.binary(), pa.binary()))], names=["bucket", "homes", "key", "place", "node"])

    def met(batches):
        parts: dict[int, list] = {}
        for b in batches:
            for k, n, key, place, node in zip(*(b.column(c) for c in ("bucket", "homes", "key", "place", "node"))):
                six = np.frombuffer(key.as_buffer(), np.uint8).reshape(-1, 6)
                wide = np.zeros((len(six), 8), np.uint8)
                wide[:, :6] = six
                who = np.frombuffer(node.as_buffer(), np.int64)[np.frombuffer(place.as_buffer(), np.uint16)]
                parts.setdefault(k.as_py(), []).append((n.as_py(), wide.view(np.uint64).ravel(), who))
        for messages in parts.values():
            home_key, home = (np.concatenate([m[i][: m[0]] for m in messages]) for i in (1, 2))
            key, who = (np.concatenate([m[i] for m in messages]) for i in (1, 2))
            by = np.argsort(home_key, kind="stable")
            home_key, home = home_key[by], home[by]
            first = np.searchsorted(home_key, key, side="left")
            many = np.searchsorted(home_key, key, side="right") - first
            live = np.flatnonzero(many)
            key, who, first, many = key[live], who[live], first[live], many[live]
            ends = np.cumsum(many)
            at = 0
            while at < len(many):
                done = int(ends[at - 1]) if at else 0
                to = max(at + 1, int(np.searchsorted(ends, done + BLOCK, side="right")))
                m = many[at:to]
                for lo in range(0, int(m.sum()), BLOCK):
                    pick = np.arange(lo, min(lo + BLOCK, int(m.sum())))
                    row = np.searchsorted(np.cumsum(m), pick, side="right")
                    x, y = who[at:to][row], home[first[at:to][row] + pick - (np.cumsum(m) - m)[row]]
                    a, b = np.minimum(x, y), np.maximum(x, y)
                    by = np.lexsort((b, a))
                    a, b = a[by], b[by]
                    keep = (a < b) & np.concatenate([[True], (a[1:] != a[:-1]) | (b[1:] != b[:-1])])
                    yield pa.RecordBatch.from_arrays([pa.array(a[keep]), pa.array(b[keep])], names=["a", "b"])
                at = to

    posted = nodes.select("node", "label_hash", "unit").mapInArrow(hashed, "bucket int, homes long, key binary, place binary, node binary")
    return posted.repartition(n_buckets, F.col("bucket")).mapInArrow(met, "a long, b long").distinct()


def near_duplicates(df: DataFrame, id_col: str, vec_col: str, label_col: str, cosine: float = 0.93, tables: int = TABLES, probes: int = PROBES, scale: float = SCALE) -> DataFrame:
    """id, n_links (other vectors with cosine at least the threshold), component_id (least id reachable) and kept, for every row."""
    rows = stage(unit_table(df, id_col, vec_col, label_col), "units")
    whole = rows.where("unit is not null").groupBy("label", "unit", "_id").agg(F.count(F.lit(1)).alias("n"))
    whole = whole.groupBy("label", "unit").agg(F.min("_id").alias("least"), F.sum(F.when(F.col("_id").isNull(), F.col("n")).otherwise(1)).alias("copies"))
    # nodes are numbered as they are written, so that every later reader sees the same numbers
    nodes = stage(whole.select("*", F.xxhash64("label").alias("label_hash"), F.monotonically_increasing_id().alias("node")), "nodes")
    pairs = candidate_pairs(nodes, tables, probes, scale, buckets_for(df, 2 << 20))
    vec = nodes.select("node", "label", "unit", "copies")
    two = pairs.join(vec.toDF("a", "la", "ua", "ca"), "a").join(vec.toDF("b", "lb", "ub", "cb"), "b").where("la = lb").select("a", "b", "ua", "ub", "ca", "cb")

    def compare(batches):
        for b in batches:
            keep = np.zeros(b.num_rows, bool)
            other = {n: (at, y) for at, y in matrices(b.column("ub")) for n in [y.shape[1]]}
            for at, x in matrices(b.column("ua")):
                if x.shape[1] in other:
                    at_y, y = other[x.shape[1]]
                    both, i, j = np.intersect1d(at, at_y, assume_unique=True, return_indices=True)
                    keep[both] = np.einsum("ij,ij->i", x[i], y[j]) >= cosine
            yield pa.RecordBatch.from_arrays([b.column(c) for c in ("a", "b", "ca", "cb")], names=["a", "b", "ca", "cb"]).filter(pa.array(keep, pa.bool_()))

    links = stage(two.mapInArrow(compare, "a long, b long, ca long, cb long"), "links")
    placed = stage(rows.where("unit is not null").join(nodes.select(F.col("label").alias("_l"), F.col("unit").alias("_u"), "node"), (F.col("label") == F.col("_l")) & (F.col("unit") == F.col("_u"))).select("_id", "node").distinct(), "placed")
    # an id with several vectors joins their components
    several = placed.where("_id is not null").groupBy("_id").agg(F.min("node").alias("a"), F.max("node").alias("z")).where("a <> z").select("_id", "a")
    joined = placed.join(several, "_id").where("a <> node").select("a", F.col("node").alias("b"))
    comps = components(links.select("a", "b").unionByName(joined))
    ends = links.select(F.col("a").alias("node"), F.col("cb").alias("n")).unionByName(links.select(F.col("b").alias("node"), F.col("ca").alias("n")))
    degree = ends.groupBy("node").agg(F.sum("n").alias("n"))
    placed_nodes = nodes.join(degree, "node", "left").join(comps, F.col("node") == F.col("id"), "left").select("label", "unit", "least", "copies", "n", F.coalesce("comp", "node").alias("comp"))
    least = placed_nodes.groupBy("comp").agg(F.min("least").alias("component_id"))
    named = stage(placed_nodes.join(least, "comp").select(F.col("label").alias("_l"), F.col("unit").alias("_u"), (F.coalesce("n", F.lit(0)) + F.col("copies") - 1).alias("n_links"), "component_id"), "named")
    out = rows.join(named, (F.col("label") == F.col("_l")) & (F.col("unit") == F.col("_u")), "left")
    component = F.when(F.col("_u").isNull(), F.col("_id")).otherwise(F.col("component_id"))
    return out.select(F.col("_id").alias(id_col), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), component.eqNullSafe(F.col("_id")).alias("kept"))
