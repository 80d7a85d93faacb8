"""A training corpus from raw documents, in five stages; each is written as Parquet and read again as the next one's documents."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilejoin.llm import line_dedup, packing, pii, quality_rules, simhash
from tilejoin.llm.common import clear_scratch, materialize, scratch_mark
from tilejoin.llm.queries import PII_KEY, word_bpe

DOCUMENTS = ("doc_id", "text", "lang", "source", "n_chars")


def _counted(docs: DataFrame) -> DataFrame:
    """The columns of documents, n_chars as the text has become (null stays null)."""
    return docs.withColumn("n_chars", F.length("text").cast("long")).select(*DOCUMENTS)


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the repetition rules pass."""
    return quality_rules.keep_good(docs).select(*DOCUMENTS)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without passages of two lines or more that an earlier one has: by content-defined chunks, then whatever they miss.

    A document of which nothing is left goes.
    """
    left = line_dedup.remove_repeated_passages(docs, every=4)
    return _counted(left.where((F.col("n_removed_lines") == 0) | (F.trim("text") != "")))


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies (five-word shingles, similarity 0.8)."""
    return simhash.keep_one_of_each(docs, width=5, similarity=0.8).select(*DOCUMENTS)


def private(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data under pseudonyms."""
    return _counted(pii.pseudonyms(docs, PII_KEY, counts=None))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents' token pieces and their places in sequences of 4096."""
    return packing.pack_documents(docs, word_bpe(), end_id=1, capacity=4096)


STAGES = [("quality_rules", quality), ("line_dedup", lines), ("simhash_near_dedup", near_copies), ("pii_pseudonyms", private), ("best_fit_packing", packed)]

#: SQL can express neither the fingerprints nor the tokens; tests/llm/test_pipeline.py holds the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    start = scratch_mark()
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name)
        clear_scratch(spark, start, keep=1)  # the stage's own tables and its input: its output is written
    return STAGES[-1][1](spark, docs, sf_dir)
