"""Cleaning of a corpus: quality rules, repeated lines, near-duplicates, benchmark leaks, and tokens at last.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; it is written as Parquet and read again as the next
one's documents. All but the last return the columns of documents.
"""

from __future__ import annotations

from relrank import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from relrank.llm import bpe, decontam, line_dedup, near_dup, quality
from relrank.llm.common import drop_staged, staged, staged_tables, table


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail a rule or come from a host that mostly fails go."""
    return quality.keep_good(docs)


def repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that repeat an earlier one go, and documents that held nothing else."""
    return line_dedup.dedup(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays; five words make a shingle, a similarity of 0.8 a link."""
    return near_dup.keep_one(docs, width=5, percent=80)


def benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a passage of the benchmark go."""
    return decontam.keep_clean(docs, table(spark, sf_dir, "benchmark"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 and the ids themselves."""
    return bpe.round_trip(docs, _tokenizer_assets.path("byte_bpe_50k.json"), keep_ids=True)


STAGES = [("quality_rules", quality_rules), ("repeated_lines", repeated_lines), ("near_duplicates", near_duplicates), ("benchmark_leaks", benchmark_leaks), ("tokens", tokens)]

#: MinHash, latent retrieval and BPE have no SQL form; tests hold the pipeline against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of the last stage. What a stage has written for itself, and the documents that it got, go when its
    result is written. Defined results are those of the stages' modules: null and empty texts fail the quality
    rules; repeated rows are one document to line dedup and to near-dedup, and stay or go together; an empty table
    gives an empty result."""
    docs, before = table(spark, sf_dir, "documents"), staged_tables()
    for _, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir))
        drop_staged(since=before, but=docs)
    return STAGES[-1][1](spark, docs, sf_dir)
