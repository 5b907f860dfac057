"""From raw documents to packed windows: five stages, each over all that the one before it kept.

quality   documents that the line-chain model rejects go
near      of each group of near copies the smallest id stays
repeats   strings of 100 bytes that appeared earlier are cut out of the texts
secrets   credentials are masked
packing   windows of at most 2048 tokens
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from graphsieve.llm import jaccard, packing, quality, secrets, suffix_dedup
from graphsieve.llm.util import stored_alone, stored_count, table, tokenizer_file


def drop_low_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.keep_good(docs, quality.train(docs, table(spark, sf_dir, "labels")))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return jaccard.keep_first(docs)


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return suffix_dedup.remove_repeats(docs)


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secrets.redact(docs)


def pack_windows(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack_documents(docs, tokenizer_file("word_bpe_49k.json"))


STAGES = [("quality", drop_low_quality), ("near", drop_near_copies), ("repeats", cut_repeats), ("secrets", mask_secrets), ("packing", pack_windows)]

#: Trained models, merges and packing have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, before = table(spark, sf_dir, "documents"), stored_count()
    for _, stage in STAGES[:-1]:
        docs = stored_alone(stage(spark, docs, sf_dir), before)
    return STAGES[-1][1](spark, docs, sf_dir)
