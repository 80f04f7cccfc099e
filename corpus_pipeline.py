"""The corpus pipeline: language, lines, near-duplicates, mix, tokens; each stage is written and read by the next."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from quietcount.llm import bpe, language, lines, minhash, mixing
from quietcount.llm.common import pinned, read_documents


def keep_recognised(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a recognised language go."""
    return language.identified_documents(docs)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines seen before (within the edit distance) go; documents of nothing else go with them."""
    return lines.deduplicated_documents(docs)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays."""
    return minhash.one_of_each_group(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it."""
    return mixing.mixed_documents(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document, with digests of ids and of the decoded bytes."""
    return bpe.encode_documents(docs, *bpe.public_vocabulary())


STAGES = [
    ("language_id", keep_recognised),
    ("line_dedup", drop_repeated_lines),
    ("minhash_dedup", drop_near_duplicates),
    ("mix_sources", mix),
    ("byte_bpe", encode),
]

#: Kernels, edit distances and merges have no SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_documents(spark, sf_dir)
    for _, stage in STAGES[:-1]:
        docs = pinned(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
