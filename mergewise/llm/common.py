"""Shared pieces: staged tables in the shared folder, plan sizes, and vectorised text work for Arrow batches."""

from __future__ import annotations

import ctypes
import gc
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from py4j.protocol import Py4JError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Text bytes that one vectorised step handles; longer documents form a step of their own.
CHUNK_BYTES = 2 << 20
#: Rows of text in one Arrow batch.
BATCH_ROWS = 500
#: Share of the driver's heap from which staging collects garbage, so that the heap shrinks again.
HEAP_HELD = 0.5
U64 = np.uint64
_POLY = U64(0x9E3779B97F4A7C15)
_M1, _M2 = U64(0xBF58476D1CE4E5B9), U64(0x94D049BB133111EB)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; in local mode only, a temporary one where the session names none."""
    sc = spark.sparkContext
    if not sc.getConf().get("spark.checkpoint.dir") and sc.getCheckpointDir() is None:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="mergewise-"))
    return sc.getCheckpointDir() or sc.getConf().get("spark.checkpoint.dir")


def stage(df: DataFrame, name: str) -> DataFrame:
    """Write df to the shared folder and read it back: cuts lineage, survives lost executors, keeps column pruning."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    if (heap := spark._jvm.java.lang.Runtime.getRuntime()).totalMemory() > HEAP_HELD * heap.maxMemory():
        release(spark)
    return spark.read.schema(df.schema).parquet(path)


def discard(spark: SparkSession, path: str) -> None:
    """Delete a staged table that nothing reads any more."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def free_name(df: DataFrame, name: str) -> str:
    """name, with underscores in front until no column of df has it (case does not matter to Spark)."""
    used = {c.lower() for c in df.columns}
    while name.lower() in used:
        name = "_" + name
    return name


def release(spark: SparkSession) -> None:
    """Collect garbage on the driver, so that Spark's cleaner drops the shuffle files of finished writes now rather than at some later collection, and give free memory back, Python's and the JVM's."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
        libc.malloc_trim(0)
    spark.sparkContext._jvm.System.gc()
    trim_jvm(spark)


def trim_jvm(spark: SparkSession) -> str | None:
    """Have the driver's JVM give back what its C library keeps of freed native memory, by the JVM's own diagnostic command, and return its report; JVMs without that command do nothing."""
    lang, new_array = spark._jvm.java.lang, spark.sparkContext._gateway.new_array
    kinds, args = new_array(lang.Class, 4), new_array(lang.Object, 4)
    for i, name in enumerate(("javax.management.ObjectName", "java.lang.String", "[Ljava.lang.Object;", "[Ljava.lang.String;")):
        kinds[i] = lang.Class.forName(name)
    args[0], args[1] = spark._jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap"
    try:  # by the interface: the bean server's class is not open to callers
        return lang.Class.forName("javax.management.MBeanServer").getMethod("invoke", kinds).invoke(lang.management.ManagementFactory.getPlatformMBeanServer(), args)
    except Py4JError:
        return None


def plan_bytes(df: DataFrame) -> int:
    """The optimiser's size estimate of df (file sizes for plain scans); where it has none, the bytes of the string columns, counted."""
    known = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    if known < 1 << 50:
        return known
    texts = [F.coalesce(F.sum(F.octet_length(c)), F.lit(0)) for c, t in df.dtypes if t == "string"]
    return int(sum(df.agg(*texts).first())) if texts else 0


def bounded_batches(spark: SparkSession) -> None:
    """Rows of text go to Python in smaller batches than the default: long texts make ten thousand rows large on both sides."""
    if int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) > BATCH_ROWS:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))


def buckets_for(df: DataFrame, bucket_bytes: int) -> int:
    """Buckets that keep each one near bucket_bytes, and never fewer than the session's shuffle partitions."""
    least = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return int(max(least, min(200_000, plan_bytes(df) // bucket_bytes)))


def held_out(doc_id, mod: int, rest: int):
    """Contract split: crc32 of the id's decimal text modulo mod equals rest; a null id counts as not held out."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % mod == rest, F.lit(False))


def mix(x: np.ndarray) -> np.ndarray:
    """64-bit finaliser: every input bit reaches every output bit."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> U64(30))) * _M1
        x = (x ^ (x >> U64(27))) * _M2
        return x ^ (x >> U64(31))


def fold(hashes: list[np.ndarray], seed: int = 0) -> np.ndarray:
    """Order-dependent 64-bit combination of equally long hash arrays."""
    with np.errstate(over="ignore"):
        acc = np.full(len(hashes[0]), U64(seed + 1))
        for h in hashes:
            acc = acc * _POLY + h
    return mix(acc)


def text_slices(batches: Iterator[pa.RecordBatch], text: str, limit: int = CHUNK_BYTES) -> Iterator[pa.RecordBatch]:
    """Batches cut so that each holds about limit bytes of text; a null text counts as empty."""
    for batch in batches:
        if not batch.num_rows:
            continue
        size = np.asarray(pc.fill_null(pc.binary_length(batch.column(text)), 0), dtype=np.int64) + 64
        part = (np.cumsum(size) - size) // limit
        cuts = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), batch.num_rows]
        for a, b in zip(cuts, cuts[1:]):
            yield batch.slice(a, b - a)
        pa.default_memory_pool().release_unused()


def words_of(texts: pa.Array, lower: bool = True) -> tuple[pa.Array, np.ndarray]:
    """Words (maximal runs outside x20 and x09-x0D) of all texts, flat, and the len+1 offsets of each text."""
    texts = pc.fill_null(texts, "")
    parts = pc.ascii_split_whitespace(pc.ascii_lower(texts) if lower else texts)
    flat, off = parts.flatten(), np.asarray(parts.offsets, dtype=np.int64)
    off = off - off[0]
    full = np.asarray(pc.greater(pc.binary_length(flat), 0), dtype=bool)
    if not full.all():
        flat = flat.filter(pa.array(full))
        off = np.concatenate([[0], np.cumsum(full)])[off]
    return flat, off


def word_hashes(flat: pa.Array) -> tuple[np.ndarray, pa.Array, np.ndarray]:
    """Codes into the distinct words, the distinct words, and a 64-bit hash of each distinct word."""
    coded = flat.dictionary_encode()
    words = coded.dictionary
    hashes = pd.util.hash_array(words.to_numpy(zero_copy_only=False).astype(object), categorize=False) if len(words) else np.zeros(0, U64)
    return np.asarray(coded.indices, dtype=np.int64), words, hashes.astype(U64)


def shingle_sets(texts: pa.Array, width: int = 5) -> list[np.ndarray]:
    """Sorted distinct 64-bit hashes of each text's word shingles; fewer words give one hash of the whole sequence, none an empty set."""
    flat, off = words_of(texts)
    codes, _, hashes = word_hashes(flat)
    h = hashes[codes]
    n = len(h)
    rolled = fold([h[i : n - width + 1 + i] for i in range(width)], width) if n >= width else np.zeros(0, U64)
    out = []
    for a, b in zip(off[:-1], off[1:]):
        if b - a >= width:
            out.append(np.unique(rolled[a : b - width + 1]))
        elif b > a:
            out.append(fold([h[i : i + 1] for i in range(a, b)], int(b - a)))
        else:
            out.append(np.zeros(0, U64))
    return out


def binary(arrays: list[np.ndarray]) -> pa.Array:
    return pa.array([a.tobytes() for a in arrays], pa.binary())


def sum_arrays(df: DataFrame, fn, size: int, dtype=np.int64, slice_len: int = 4096) -> np.ndarray:
    """Element-wise sum over all tasks of fn(batches) -> array of a fixed size; slices are added up in streams, so only size elements ever reach the driver."""
    dtype = np.dtype(dtype)

    def part(batches):
        total = np.asarray(fn(batches), dtype=dtype)
        cuts = range(0, size, slice_len)
        used = [c for c in cuts if total[c : c + slice_len].any()]
        yield pa.RecordBatch.from_arrays([pa.array([c // slice_len for c in used], pa.int32()), binary([total[c : c + slice_len] for c in used])], names=["part", "data"])

    def add(batches):
        sums: dict[int, np.ndarray] = {}
        for b in batches:
            for k, v in zip(b.column(0).to_pylist(), b.column(1)):
                x = np.frombuffer(v.as_buffer(), dtype=dtype)
                sums[k] = sums[k] + x if k in sums else x.copy()
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), binary(list(sums.values()))], names=["part", "data"])

    kind = "part int, data binary"
    merged = df.mapInArrow(part, kind).repartition(F.col("part")).mapInArrow(add, kind)
    out = np.zeros(size, dtype)
    for r in merged.collect():
        x = np.frombuffer(r["data"], dtype=dtype)
        out[r["part"] * slice_len : r["part"] * slice_len + len(x)] = x
    return out


def word_count(text):
    """Words (maximal runs outside x20 and x09-x0D) of a text column as a long; null counts as none."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")
