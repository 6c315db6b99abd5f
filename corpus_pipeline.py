"""From raw documents to token ids: five stages, each over all rows that the one before kept."""

from __future__ import annotations

from catseries import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from catseries.llm import bpe, exact_dedup, lang_id, mixing, near_dedup
from catseries.session import stage


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose text has a language; those predicted ``und`` (no letter, or a null or empty text) go.

    Repeated rows, null ids and null sources stay; no rows, or no row with a known language, give no rows.
    """
    return lang_id.keep_known(docs)


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents with equal texts one with the smallest doc_id, also where rows or null ids repeat.

    A null text equals an empty one; a row with a null id stays only where no equal text has an id. No rows give no rows.
    """
    return exact_dedup.keep_one(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group linked by a Jaccard similarity of 0.8 or more over five-word shingles the smallest doc_id, one row of it.

    Texts without words link with nothing and stay; ties on the id go to the least text hash. No rows give no rows.
    """
    return near_dedup.drop_near_duplicates(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix of sources takes it, 0 to 3 times.

    A null source is a source of its own; null texts count no words; of rows that tie as many as fit. No rows give no rows.
    """
    return mixing.take(docs)


def encode_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id and token ids of every row; a null or empty text has no ids, repeated rows repeat, no rows give no rows."""
    return bpe.encode(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [
    ("language_id", identify_language),
    ("exact_dedup", drop_exact_copies),
    ("near_dedup", drop_near_copies),
    ("source_mixing", mix_sources),
    ("byte_bpe", encode_tokens),
]

#: Naive Bayes, MinHash components and BPE are beyond SQL; tests/llm holds the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``, each result written before the next stage reads it."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
