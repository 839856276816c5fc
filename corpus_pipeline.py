"""Corpus pipeline: five stages, each on all that the one before it kept.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written as Parquet and
read again as the next one's docs.  All but the last return the columns of documents.

Defined cases: quality_rules drops null, empty and very short texts (fewer words than its least)
and judges repeated rows alike; near_duplicates keeps one row of repeated ones and, of ties, that of
the smallest doc_id, null doc_ids always; secret_scan keeps every row and leaves null texts null;
source_mix drops rows of size 0 and treats a null source as one of its own, ties by hash and doc_id
as text; encode_pieces gives a row for each row, a null text like an empty one.  Empty tables give
empty tables, very long texts are taken whole, and extra columns are passed on by all but the last.
"""

from __future__ import annotations

from dcspark import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from dcspark.llm import mixing, neardup, pieces, quality, secrets
from dcspark.llm.common import drop, table, written


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rules keep, without the lines that failed."""
    return quality.clean(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies."""
    return neardup.distinct_documents(docs)


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, their secrets replaced by a mark."""
    return secrets.redact(docs, _tokenizer_assets.path("word_bpe_49k.json"))


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix: a row for each whole pass over a document, and one for its part of a pass."""
    return mixing.mix(docs)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row per row of the mix: piece ids and their digest."""
    return pieces.encode(docs, _tokenizer_assets.path("piece_bpe_32k.model"), keep_ids=True)


STAGES = [
    ("quality_rules", quality_rules),
    ("near_duplicates", near_duplicates),
    ("secret_scan", secret_scan),
    ("source_mix", source_mix),
    ("encode_pieces", encode_pieces),
]

#: SQL can say neither the guess-cost search nor the merging of pieces: tests/llm compares with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents."""
    docs = last = table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES[:-1]):
        last, docs = docs, written(stage(spark, docs, sf_dir), name)
        if i:
            drop(last)
    return STAGES[-1][1](spark, docs, sf_dir)
