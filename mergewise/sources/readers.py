"""Sources and sinks: tables with declared schemas, remote sites, streams of files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_csv(spark: SparkSession, path: str, schema: str, header: bool = True, corrupt: str | None = None) -> DataFrame:
    """CSV with a declared schema; rows that do not parse keep their text in the corrupt column, if one is named."""
    full = f"{schema}, {corrupt} string" if corrupt else schema
    r = spark.read.schema(full).option("header", header).option("mode", "PERMISSIVE")
    return (r.option("columnNameOfCorruptRecord", corrupt) if corrupt else r).csv(path)


def read_json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).option("mode", "PERMISSIVE").json(path)


def read_orc(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).orc(path)


def read_text(spark: SparkSession, path: str, pattern: str, names: list[str]) -> DataFrame:
    """Lines of text taken apart by a regular expression's groups."""
    return spark.read.text(path).select(*(F.regexp_extract("value", pattern, i + 1).alias(n) for i, n in enumerate(names)))


def read_site(spark: SparkSession, url: str, name: str, partition_column: str, lower: int, upper: int, partitions: int, options: dict | None = None) -> DataFrame:
    """A relation in another database over JDBC: filters on its columns are evaluated at that site before rows are shipped."""
    return (
        spark.read.format("jdbc").options(**(options or {})).option("url", url).option("dbtable", name).option("partitionColumn", partition_column)
        .option("lowerBound", lower).option("upperBound", upper).option("numPartitions", partitions).option("pushDownPredicate", True).load()
    )


def stream_parquet(spark: SparkSession, path: str, schema: T.StructType, files_per_batch: int | None = None) -> DataFrame:
    """Files of a folder as they arrive; a single file is taken from its folder by name, whatever the store."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    r = spark.readStream.schema(schema)
    r = r.option("maxFilesPerTrigger", files_per_batch) if files_per_batch else r
    if p.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory():
        return r.parquet(path)
    return r.option("pathGlobFilter", p.getName()).parquet(p.getParent().toString())


def write_parquet(df: DataFrame, path: str, partition_by: list[str] | None = None, mode: str = "error") -> None:
    w = df.write.mode(mode)
    (w.partitionBy(*partition_by) if partition_by else w).parquet(path)


def write_bucketed(df: DataFrame, name: str, path: str, keys: list[str], buckets: int) -> DataFrame:
    """A table bucketed by join keys: later joins on them need no shuffle of this side."""
    df.repartition(buckets, *keys).write.bucketBy(buckets, *keys).sortBy(*keys).option("path", path).saveAsTable(name)
    return df.sparkSession.table(name)


def discard(df: DataFrame) -> None:
    """Run the whole plan and keep nothing; for benchmarks."""
    df.write.format("noop").mode("overwrite").save()
