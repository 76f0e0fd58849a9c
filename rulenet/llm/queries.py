"""The queries of the ten operators and the pipeline, as registered in ``__spark_entry__.py``."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rulenet.llm.common import table


def op1_lz_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rulenet.llm.lz_fingerprint import compare_with_edit

    return compare_with_edit(table(spark, sf_dir, "documents"))


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rulenet.llm.suffix_dedup import dedup_substrings

    return dedup_substrings(table(spark, sf_dir, "documents")).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")


def op3_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rulenet.llm.quality import graded, score_documents, train

    docs = table(spark, sf_dir, "documents")
    return score_documents(docs, train(docs, graded(table(spark, sf_dir, "labels"))))


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rulenet.llm.line_dedup import dedup_lines

    return dedup_lines(table(spark, sf_dir, "documents"))


def op5_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rulenet.llm.ngram_join import similarity_classes

    return similarity_classes(table(spark, sf_dir, "documents"))


def op6_unit_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rulenet.llm.unit_dedup import dedup_units

    return dedup_units(table(spark, sf_dir, "documents")).select("doc_id", "n_chars", "n_removed", "n_spans", "spans", "kept_sha256")


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rulenet.llm.toxicity import score_documents, train

    docs = table(spark, sf_dir, "documents")
    return score_documents(docs, train(docs, table(spark, sf_dir, "labels")))


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rulenet.llm.decontamination import contaminated

    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op9_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rulenet.llm.byte_bpe import round_trip

    return round_trip(table(spark, sf_dir, "documents"))


def op10_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rulenet.llm.token_files import digests, read_token_files, tokenize, write_token_files

    docs = table(spark, sf_dir, "documents")
    return digests(read_token_files(write_token_files(tokenize(docs), docs)))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_lz_fingerprint, op2_suffix_dedup, op3_quality_classifier, op4_line_dedup, op5_ngram_join, op6_unit_dedup, op7_toxicity, op8_decontamination, op9_byte_bpe, op10_token_files, pipeline)}
