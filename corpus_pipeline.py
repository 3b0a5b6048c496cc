"""Corpus pipeline: quality rules, near-duplicates, decontamination, mixing, token ids.

``STAGES`` lists (name, function); each function takes (spark, docs, sf_dir) and returns a DataFrame
that is written and read again as the next one's ``docs``. All but the last return the columns of
``documents`` and whole rows; the last returns what the token shards hold for each document.
"""

from __future__ import annotations

from summable import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from summable.llm import decontaminate, mixing, quality_rules, simhash, token_store
from summable.llm.common import materialise, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules keep."""
    return quality_rules.keep(docs, _tokenizer_assets.path("piece_bpe_32k.model"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group: five-word shingles, similarity 0.8 or more."""
    return simhash.representatives(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a passage of the benchmark."""
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A draw whose expected tokens hold the tempered source, language and topic marginals, as large as they
    allow."""
    return mixing.select_documents(docs, alpha=0.95)


def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token shards of the documents, and per document what they hold."""
    return token_store.token_ids(spark, docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [
    ("quality rules", quality),
    ("near-duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("mixture", mixture),
    ("token ids", token_ids),
]

#: Tokenising and the measured verdicts have no SQL form; tests compare with brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = materialise(docs, "pipeline")
    return docs
