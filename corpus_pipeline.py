"""From raw documents to packed training sequences: five stages, each on all that the one before kept.

A stage takes (spark, docs, sf_dir) and returns the rows that go on, with the columns of documents; the last
returns packed pieces.  `run` writes each stage's rows as Parquet in the shared folder and reads them again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from equipart.llm import exact_dedup, mixing, near_dedup, packing, quality_rules
from equipart.llm.common import keep_table, read
from equipart.llm.queries import tokenizer_file


def by_quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rules reject go."""
    return quality_rules.kept_documents(docs)


def by_exact_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of equal texts stays."""
    return exact_dedup.drop_exact_duplicates(docs)


def by_near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group stays."""
    return near_dedup.drop_near_duplicates(docs)


def by_mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in as many copies as the mix of sources takes."""
    return mixing.mixed_documents(docs)


def by_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces in packed sequences."""
    return packing.pack_pieces(docs, tokenizer_file())


STAGES = [
    ("quality_rules", by_quality_rules),
    ("exact_dedup", by_exact_dedup),
    ("minhash_near_dedup", by_near_dedup),
    ("source_mixing", by_mixing),
    ("best_fit_packing", by_packing),
]

#: SQL cannot express the forest, the robust estimates or the packing; tests hold each stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = keep_table(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
