"""From raw documents to a mixed corpus: language ID, near-duplicate removal, decontamination, secret masking, source mixing.

Every stage but the last takes and returns the columns of documents; its decisions take effect on what the next one reads.
The last returns the mixing table: which documents the mix takes, and how many of their words.

Defined cases, by stage. 1: documents without letters, null texts among them, go; so do those whose language is unsure, and texts untypical of every
learned language. 2: one row of each component stays, the least id (null ids last), then the least text hash; rows that repeat id and text are one
document; texts without words link with nothing and stay. 3: texts without words match no item. 4: every document stays; null texts stay null. 5: texts without words
take nothing. Texts of any length are read whole; an empty table gives an empty one; columns beside those of documents pass through stages 1 to 4,
whatever their names.
"""

from __future__ import annotations

import functools
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mergewise.llm import decontaminate, language_id, mixing, ngram_join, secrets
from mergewise.llm.common import held_out, release, shared_dir


def lean(stage: Callable[..., DataFrame]) -> Callable[..., DataFrame]:
    """The stage, with the driver's free memory given back before it plans and again before its result is written."""

    @functools.wraps(stage)
    def run_lean(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        release(spark)
        out = stage(spark, docs, sf_dir)
        release(spark)
        return out

    return run_lean


@lean
def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is undetermined, unsure, or not one of those learned go."""
    model = language_id.train(docs.where(~held_out("doc_id", 4, 2)), "doc_id", "text", "lang")
    return language_id.keep_recognised(docs, "text", model)


@lean
def remove_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays."""
    return ngram_join.keep_one_of_each(docs, "doc_id", "text")


@lean
def remove_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that repeat or paraphrase a benchmark item go."""
    return decontaminate.drop_leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), "text")


@lean
def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are replaced in the texts; every document stays."""
    masked = secrets.mask_secrets(docs, "doc_id", "text", owner_col="source", repo_col="doc_id")
    return masked.withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


@lean
def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document with its source's token target and the words that the mix takes of it."""
    return mixing.mix_sources(docs, "doc_id", "source", "text")


STAGES = [
    ("language_id", identify_language), ("ngram_jaccard_join", remove_near_duplicates), ("benchmark_decontamination", remove_benchmark_leaks),
    ("secret_scans", mask_secrets), ("source_mixing", mix),
]

#: Learned models and hash-based similarity have no SQL form; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each one's result is written to the shared folder and read again."""
    base = f"{shared_dir(spark).rstrip('/')}/pipeline-{uuid.uuid4().hex}"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.parquet(f"{base}/{name}")
        docs = spark.read.parquet(f"{base}/{name}")
    release(spark)
    return docs
