"""A corpus pipeline of five stages; each stage's result is written as Parquet and read again as the next one's input.

All stages but the last return the columns of ``documents``; the last adds the token ids.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from treematch.llm import byte_bpe, exact_dedup, mixing, quality_rules, simhash_dedup
from treematch.llm.common import ensure_checkpoint_dir, table


def quality_rules_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the base check and the weakly supervised posterior."""
    return quality_rules.keep_good(docs)


def exact_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The owner of each group of equal texts."""
    return exact_dedup.keep_owners(docs)


def simhash_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of smallest doc_id of each component of near duplicates."""
    return simhash_dedup.keep_first(docs)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each leaf's token prefix under the production weights; one epoch, so no document comes back twice."""
    return mixing.keep_mixed(docs, mixing.PRODUCTION)


def byte_bpe_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents with their token ids."""
    return byte_bpe.with_tokens(docs)


STAGES = [
    ("quality rules", quality_rules_stage),
    ("exact dedup", exact_dedup_stage),
    ("simhash near-dedup", simhash_stage),
    ("source mixing", mixing_stage),
    ("byte bpe", byte_bpe_stage),
]

#: The label model and the hashes of the stages have no SQL form; tests hold run() against the stages' brute-force forms.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of the last stage over ``documents``."""
    docs = table(spark, sf_dir, "documents")
    ensure_checkpoint_dir(spark)
    base = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/pipeline-{uuid.uuid4().hex}"
    for k, (_, stage) in enumerate(STAGES[:-1]):
        where = f"{base}/{k}"
        stage(spark, docs, sf_dir).write.parquet(where)
        docs = spark.read.parquet(where)
    return STAGES[-1][1](spark, docs, sf_dir)
