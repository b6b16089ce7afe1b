"""From raw documents to token ids in five stages.

Each stage reads what the one before it has kept, as Parquet; all but the last return the columns of documents, whatever
these are besides ``doc_id`` and ``text``.

Null and empty texts are scored and fingerprinted as empty; those that stay come out with no tokens. Rows without an id
are never duplicates of another and stay. Of repeated rows, and of rows that share an id and link, one stays; rows that
share an id and differ stay both. Very long texts go through whole. A score of one half is kept. Empty tables give an
empty result, and without labels every score is one half.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from terrajoin.llm.bpe import encode_documents
from terrajoin.llm.common import stash, table
from terrajoin.llm.decontam import clean_documents
from terrajoin.llm.line_quality import good_documents
from terrajoin.llm.pii import mask_documents
from terrajoin.llm.simhash import one_of_each


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose lines are good on the whole stay."""
    return good_documents(docs, table(spark, sf_dir, "labels"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of linked fingerprints stays."""
    return one_of_each(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of which a twentieth or more is benchmark text go."""
    return clean_documents(docs, table(spark, sf_dir, "benchmark"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data are replaced by their kind."""
    return mask_documents(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of what is left, with their number and digests."""
    from terrajoin import _tokenizer_assets

    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    return encode_documents(docs, path, _tokenizer_assets.PATTERN, with_ids=True)


STAGES = [
    ("quality", quality),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("personal_data", personal_data),
    ("tokens", tokens),
]

#: The stages learn models and follow links, which SQL can't express; tests hold run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stash(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
