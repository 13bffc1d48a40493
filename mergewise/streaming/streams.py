"""Streams: joins and conflict counts over arriving records. Results go to a parquet sink in the shared folder."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from mergewise.sources.readers import stream_parquet
from mergewise.sources.shared import fresh_path


def drain(stream: DataFrame, name: str) -> DataFrame:
    """Process everything available in append mode and return what was written."""
    spark = stream.sparkSession
    out = fresh_path(spark, name)
    q = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", fresh_path(spark, f"{name}-progress")).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def drain_batches(stream: DataFrame, name: str, write: Callable[[DataFrame, int], None]) -> None:
    """Process everything available batch by batch with a function that must be idempotent for a batch id."""
    q = stream.writeStream.foreachBatch(write).option("checkpointLocation", fresh_path(stream.sparkSession, f"{name}-progress")).trigger(availableNow=True).start()
    q.awaitTermination()


def events(spark: SparkSession, path: str, schema: T.StructType, delay: str) -> DataFrame:
    """Event stream with a watermark; times without a zone are read as UTC instants."""
    return stream_parquet(spark, path, schema).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def windowed_counts(stream: DataFrame, length: str, slide: str | None = None) -> DataFrame:
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return stream.groupBy(w, "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), F.col("window.end").alias("end"), "event_type", "n")


def sessions(stream: DataFrame, gap: str) -> DataFrame:
    return stream.groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "user_id", "n")


def stream_entity_join(stream: DataFrame, static: DataFrame, key: str, static_key: str) -> DataFrame:
    """Arriving records against a stored relation on a compatible key."""
    return stream.join(static, F.col(key) == F.col(static_key))


def stream_stream_entity_join(left: DataFrame, right: DataFrame, key: str, right_key: str, left_time: str, right_time: str, within: str) -> DataFrame:
    """Two streams of one entity's records on a compatible key: the right record arrives at most within after the left one. Both sides are watermarked, so the state is bounded."""
    reach = F.expr(f"INTERVAL {within}")
    return left.join(right, (F.col(key) == F.col(right_key)) & (F.col(right_time) >= F.col(left_time)) & (F.col(right_time) <= F.col(left_time) + reach))


def late(stored: DataFrame, spark: SparkSession, delay: str, parts: list[str]) -> DataFrame:
    """stored events replayed in micro-batches, one for each condition in parts, in that order, counted by hour: rows behind the watermark are dropped."""
    base = fresh_path(spark, "replay")
    for i, part in enumerate(parts):
        stored.where(part).coalesce(1).write.parquet(f"{base}/{i:03d}")
    files = spark.readStream.schema(stored.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(base)
    return drain(windowed_counts(files.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay), "1 hour"), "late")


def stream_neighborhood_join(left: DataFrame, right: DataFrame, left_time: str, right_time: str, seconds: int, also: list[tuple[str, str]] = ()) -> DataFrame:
    """Two streams within a time distance: equal time bins (the right side goes into three) narrow the pairs, both watermarks bound the state."""
    reach = F.expr(f"INTERVAL {seconds} SECONDS")
    place = lambda c: F.floor(F.unix_micros(c) / F.lit(seconds * 1_000_000))
    l = left.withColumn("_bin", place(left_time))  # noqa: E741
    r = right.withColumn("_rbin", F.explode(F.array(*(place(right_time) + d for d in (-1, 0, 1)))))
    on = (F.col("_bin") == F.col("_rbin")) & (F.col(left_time) >= F.col(right_time) - reach) & (F.col(left_time) <= F.col(right_time) + reach)
    for a, b in also:
        on = on & (F.col(a) == F.col(b))
    return l.join(r, on).drop("_bin", "_rbin")


def deduplicated(stream: DataFrame, keys: list[str]) -> DataFrame:
    return stream.dropDuplicatesWithinWatermark(keys)


def latest_integrated(stream: DataFrame, key: str, value: str) -> DataFrame:
    """Running partial value of each entity: counts of the candidates seen so far, kept as state; every batch emits the entities it touched."""

    def step(k, batches, state):
        seen = dict(zip(*state.get)) if state.exists else {}
        for b in batches:
            for v, n in b[value].value_counts().items():
                seen[v] = seen.get(v, 0) + int(n)
        state.update((list(seen), [int(n) for n in seen.values()]))
        total = sum(seen.values())
        import pandas as pd

        yield pd.DataFrame({"id": [k[0]] * len(seen), "value": list(seen), "prob": [n / total for n in seen.values()]})

    kind = "id long, value string, prob double"
    return stream.groupBy(key).applyInPandasWithState(step, kind, "values array<string>, counts array<long>", "append", "NoTimeout")
