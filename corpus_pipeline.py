"""The corpus pipeline: quality rules, near duplicates, decontamination, personal data, tokens.

Each stage takes the documents that its predecessor kept, with their columns, and
its decisions take effect; the last one returns the encoded documents.  Stages are
written as Parquet and read again, so a lost executor costs a part of one stage.

Edge cases: documents with a null or empty text fail the quality rules; rows repeated
under one id become one, rows without an id stay; very long texts go through whole; of
near copies the least id stays; an empty table gives no rows; extra columns of any name
are kept up to the last stage.
"""

from __future__ import annotations

import uuid

from entity_engine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from entity_engine.llm.bpe_stream import encode_documents
from entity_engine.llm.common import read, shared_folder
from entity_engine.llm.decontaminate import remove_contaminated
from entity_engine.llm.ngram_join import deduplicate
from entity_engine.llm.pii import redact
from entity_engine.llm.quality_rules import clean_documents


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail the rules or are depleted go; frequent lines go from the others."""
    return clean_documents(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays."""
    return deduplicate(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    return remove_contaminated(docs, read(spark, sf_dir, "benchmark"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Spans of personal data become their kind in angle brackets."""
    return redact(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each document, with the digests of the ids and of the text they decode to."""
    return encode_documents(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("quality rules", quality),
    ("n-gram Jaccard join", near_duplicates),
    ("benchmark decontamination", decontaminate),
    ("personal data", personal_data),
    ("BPE encoding", tokens),
]

#: Automata, trained trees and merges can't be expressed in SQL; the tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    folder = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    for k, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}")
        docs = spark.read.parquet(f"{folder}/{k}")
    return docs
