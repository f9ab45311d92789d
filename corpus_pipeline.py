"""Corpus pipeline: documents without toxic ones, common lines, near copies and leaks, as token ids.

Each stage takes ``(spark, docs, sf_dir)``, works on all that its predecessor kept, and gives a
DataFrame that is written as Parquet and read again as the next one's ``docs``.  All stages but the
last keep the columns of ``docs``; ``n_chars`` follows the text.
"""

from __future__ import annotations

from quotapath import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quotapath.llm import bpe, decontaminate, lines, simhash, toxicity
from quotapath.llm.common import stage_table, table


def toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity model rejects go (score of 0.7 or more)."""
    return toxicity.drop_toxic(docs, table(spark, sf_dir, "labels"))


def common_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines found in ten documents or more go; the documents stay, even if nothing is left of them."""
    out = lines.drop_common_lines(docs, min_docs=10).drop("n_lines", "n_dropped")
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(*docs.columns)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of linked fingerprints stays, that of the least doc_id."""
    return simhash.keep_one(docs)


def benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item, whole but for a few edits, go."""
    return decontaminate.drop_leaks(docs, table(spark, sf_dir, "benchmark"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of what is left, and the digest of the bytes that they decode to."""
    return bpe.encode_checked(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [
    ("toxicity", toxic),
    ("line_dedup", common_lines),
    ("simhash_near_dedup", near_copies),
    ("decontamination", benchmark_leaks),
    ("bpe", tokens),
]

#: Models, fingerprints and tokens are beyond SQL; the tests hold each stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each result written before the next stage reads it."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stage_table(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
