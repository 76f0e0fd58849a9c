"""Training-corpus pipeline: five stages, each written as Parquet and read again by the next.

Part of the subpackage ``rulenet.llm``.  Every stage works on all documents that
its predecessor kept.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rulenet.llm import byte_bpe, decontamination, line_dedup, ngram_join, quality
from rulenet.llm.common import stored, table


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose tail probability of a good grade is below one half go."""
    labels = table(spark, sf_dir, "labels")
    return quality.select_documents(docs, quality.train(docs, quality.graded(labels)))


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines of ten documents or more go from every text; documents stay, if only with an empty text."""
    return line_dedup.without_frequent_lines(docs)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates stays, the one with the least id."""
    return ngram_join.one_of_each_class(docs)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    return decontamination.without_contaminated(docs, table(spark, sf_dir, "benchmark"))


def encoding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Byte-level BPE of what is left, with digests of the ids and of the decoded bytes."""
    return byte_bpe.round_trip(docs)


STAGES = [
    ("quality classifier", quality_stage),
    ("line dedup", line_stage),
    ("n-gram Jaccard join", near_duplicate_stage),
    ("benchmark decontamination", decontamination_stage),
    ("byte-level BPE", encoding_stage),
]

#: SQL can't express the classifier, MinHash candidates or BPE; tests/llm compares with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
