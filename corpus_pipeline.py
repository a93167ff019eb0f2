"""A corpus from documents to packed sequences: five operators in turn.

Each stage takes the documents that its predecessor kept and returns those that it
keeps, in the columns of documents; the last returns the pieces of sequences.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from learned_postings.llm import decontamination, minhash_dedup, packing, quality, substring_dedup
from learned_postings.llm.common import drop_written, stored, table, written


def good_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier, fitted on labelled rows outside the held-out fold, predicts 1."""
    labels = table(spark, sf_dir, "labels").where(~quality.held_out())
    return quality.keep_good(docs, quality.train(docs, labels))


def unlike_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates (five words, similarity 0.8)."""
    return minhash_dedup.keep_one(docs)


def without_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the long passages that another document holds."""
    return substring_dedup.clean_documents(docs)


def uncontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no window of a benchmark item occurs."""
    return decontamination.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences along the Hilbert curve."""
    return packing.pack(docs)


STAGES = [
    ("quality_classifier", good_documents),
    ("minhash_near_dedup", unlike_documents),
    ("substring_dedup", without_repeats),
    ("benchmark_decontamination", uncontaminated),
    ("hilbert_packing", packed),
]

#: SQL expresses neither the classifier nor the packing.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    before = written(spark)
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name)
        # Of a stage that is written only its own table is read again.
        drop_written(spark, [*before, written(spark)[-1]])
    return STAGES[-1][1](spark, docs, sf_dir)
