"""A corpus pipeline out of the training-data operators: each stage reads what the one before wrote.

Toxic documents go, then exact copies, then near copies (one of each group stays), then sources are mixed to their weights (rows repeat or go), and what is left
is encoded.  All stages but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from trajagg.llm.byte_bpe import tokens
from trajagg.llm.common import documents, stored, tidy_driver
from trajagg.llm.exact_dedup import drop_exact_copies
from trajagg.llm.mixing import apply_mix
from trajagg.llm.near_dedup import drop_near_copies
from trajagg.llm.queries import ship
from trajagg.llm.toxicity import drop_toxic


BLOCK_WORDS = 150_000  # distinct words of a block of texts: the stages before leave executors less memory than a query alone has


def begin(spark: SparkSession) -> None:
    """Workers have the package; the driver gives back what the stage before left."""
    ship(spark)
    tidy_driver(spark)


def without_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    begin(spark)
    return drop_toxic(docs, spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic"))


def without_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    begin(spark)
    return drop_exact_copies(docs)


def without_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    begin(spark)
    return drop_near_copies(docs)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    begin(spark)
    return apply_mix(docs)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    begin(spark)
    return tokens(docs, block_words=BLOCK_WORDS)


STAGES = [("toxicity", without_toxic), ("exact_dedup", without_copies), ("near_dedup", without_near_copies), ("mixing", mixed), ("byte_bpe", encoded)]

#: The trained filter and the seeded mix have no SQL; tests/llm/test_ops.py holds every stage's rows and run()'s against plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
