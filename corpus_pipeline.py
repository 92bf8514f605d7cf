"""A corpus pipeline of five stages: quality, line dedup, near duplicates, personal data, packing.

Each stage takes (spark, docs, sf_dir) and works on all rows its predecessor kept; all but the last return the columns of
documents.

Defined cases. Null text: scored like an empty one, one empty line, near nothing, without personal data, the end id alone; it stays null up to
the packing. Null id: scored and kept like others, its lines neither counted nor dropped, never a copy, packed. Repeated rows of one id: scored
each; they lose the same lines; they are one document to the near-duplicate stage, so all of them stay or go; redacted and packed each. Null
metadata is a value of its own. Without labels of both classes nothing is rejected. Columns beyond those of documents pass through all stages
but the last. An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from trigrid.llm import line_dedup, near_dup, packing, pii, quality
from trigrid.llm.common import documents, materialize


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the co-trained classifier rejects go."""
    return quality.keep_good(docs, quality.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that many documents share stay in one of them. A document left without text stays, empty."""
    return line_dedup.line_dedup(docs).select(*docs.columns)


def near_dup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates stays; a stage links from a similarity of 0.8 on (op5 alone asks for 0.85)."""
    return near_dup.keep_one(docs, percent=80)


def pii_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data are replaced by their kind."""
    return pii.redact_documents(docs)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces placed in sequences of at most 2048 tokens."""
    return packing.pack(docs)


STAGES = [
    ("quality", quality_stage),
    ("line_dedup", line_stage),
    ("near_dup", near_dup_stage),
    ("pii", pii_stage),
    ("packing", packing_stage),
]

#: Three stages can't be said in SQL; tests compare each with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
