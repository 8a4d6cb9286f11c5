"""The training-corpus pipeline: five stages over ``documents``.

Each stage takes all that its predecessor kept; its result is written as Parquet in the
shared folder and read again. All stages but the last return the columns of documents.
"""

from __future__ import annotations

import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from projclust.llm import langid, mixing, simhash_gray, sstable, tiling
from projclust.llm.queries import END_ID, TOKENIZER
from projclust.session import load, written


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without a letter or too unlike every learned language."""
    return langid.keep_known(docs, langid.train(docs.where(~langid.is_held_out())))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicates the document with the smallest doc_id stays.
    Repeated rows of one doc_id are one document; rows without a doc_id stay."""
    return simhash_gray.one_of_each(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that cover a benchmark item."""
    return tiling.clean_documents(docs, load(spark, sf_dir, "benchmark"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeats or leaves out documents so that sources meet their target weights."""
    return mixing.repeated_documents(docs)


def token_shards(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Writes token shards; returns what is read back from them."""
    return sstable.read_shards(sstable.write_shards(docs, _tokenizer_assets.path(TOKENIZER), END_ID))


STAGES = [
    ("language_id", language),
    ("simhash_near_dedup", near_duplicates),
    ("benchmark_decontamination", decontaminate),
    ("source_mixing", mix),
    ("token_shards", token_shards),
]

#: The trained language model, XXH64 fingerprints and the tokenizer can't be expressed in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
