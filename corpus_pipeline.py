"""The corpus pipeline: language ID, line dedup, near-duplicate removal, decontamination, BPE encoding.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; run() writes it to the shared folder and reads it again as the
next stage's documents. All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from panelgroup.llm import bpe, decontaminate, langid, line_dedup, queries, simhash
from panelgroup.llm.common import bounded_batches, materialize, table


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a language, or of which no language explains three tenths, go."""
    bounded_batches(spark)
    return langid.keep_identified(docs, *langid.train(docs.select("text", "lang")))


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines equal, or within the edits that their length allows, to a line of an earlier document or place go; documents left without a line go."""
    bounded_batches(spark)
    return line_dedup.remove_repeated_lines(docs)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of documents that share four fifths of their five-word shingles, the one with the least doc_id stays."""
    bounded_batches(spark)
    return simhash.keep_first(docs, width=5, similarity=0.8)


def remove_benchmark_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of test items are cut; documents that are mostly such passages go."""
    bounded_batches(spark)
    return decontaminate.decontaminate(docs, table(spark, sf_dir, "benchmark", "item_id", "text"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every text, with digests of the ids and of the decoded text."""
    bounded_batches(spark)
    return bpe.encode_documents(docs, queries.tokenizer_path(), with_ids=True)


STAGES = [
    ("language_id", identify_language),
    ("line_dedup", drop_repeated_lines),
    ("near_duplicates", drop_near_duplicates),
    ("decontamination", remove_benchmark_passages),
    ("bpe", encode),
]

#: Most stages are beyond SQL: tests compare them with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES:
        docs = materialize(stage(spark, docs, sf_dir))
    return docs
