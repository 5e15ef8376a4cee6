"""The corpus pipeline: quality rules, near-duplicates, repeated passages, personal data, packing.

Each stage takes (spark, docs, sf_dir); docs has the columns of documents. All but the last return
those columns, and others that docs has besides.

Defined cases, stage by stage: a null or empty text is rejected by the quality rules; a text without
words is near nothing and stays; a text shorter than a window loses nothing; a text without personal
data stays as it is; a null text is packed as its end id alone. Of near-duplicates the least id stays,
so ties don't arise; repeated rows of an id are one document. Empty tables give empty tables. Texts of
any length are processed whole.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from llm import near_dedup, packing, pii, quality_rules, substring_dedup
from llm.spark_util import documents, stage


def drop_low_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules reject go."""
    return quality_rules.keep_good(docs)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The least id of each near-duplicate group stays: shingles of five words, similarity 0.8."""
    return near_dedup.deduplicate(docs)


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Windows of 50 words that a document with a smaller id has go."""
    return substring_dedup.remove_repeats(docs)


def redact_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data give way to the name of their kind."""
    return pii.redact(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents with their places in sequences of 1024 tokens."""
    from llm import _tokenizer_assets

    return packing.pack_documents(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [
    ("quality rules", drop_low_quality),
    ("near-duplicates", drop_near_duplicates),
    ("substring dedup", cut_repeats),
    ("personal data", redact_personal_data),
    ("packing", pack_sequences),
]
#: Tokenization, the span classifier and packing aren't SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for k, (_, step) in enumerate(STAGES):
        docs = step(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = stage(docs)
    return docs
