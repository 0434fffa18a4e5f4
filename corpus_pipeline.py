"""The corpus pipeline: each stage works on all that its predecessor kept, written as Parquet and read again.

Defined results, beside those of the stages' operators: rows without an id are scored, mixed and encoded like others,
and are neither near copies nor searched for repeated strings; null texts are empty from the search for repeated strings on; rows that repeat as a whole stay together or go together, but in the mix; an empty table gives an empty
result; further columns are carried along up to the encoding, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from listmeet.llm import bpe, mixing, repeats, simhash, toxicity
from listmeet.llm.common import cut, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the subsequence-kernel machine does not reject."""
    return toxicity.keep_clean(docs, table(spark, sf_dir, "labels"))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The smallest id of every class that SimHash fingerprints find and a similarity of 0.8 confirms; rows without an id stay."""
    return simhash.keep_first(docs)


def drop_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the bytes under strings that a smaller id holds too."""
    return repeats.without_repeats(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document as often as the mix takes it."""
    return mixing.mix(docs, shard=None, order=None)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Digests of the token ids and of the decoded text of every document."""
    return bpe.token_digests(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_copies),
    ("repeated_strings", drop_repeats),
    ("mixing", mix_sources),
    ("encoding", encode),
]
# Kernel scores, fingerprints and tokens are beyond SQL; the tests run every stage against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
