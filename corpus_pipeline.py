"""Corpus pipeline: language filter, near-duplicates, repeated passages, source mix, token ids.

Each stage takes (spark, docs, sf_dir) and works on all rows that its predecessor kept; all but the last
return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from outerskew.llm import langid, merges, mixing, passages, simhash
from outerskew.llm.common import fresh_dir, remove_dir, table
from outerskew.llm.queries import PIECES


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a learned language; texts that are null, have no letter or hardly a known n-gram go."""
    return langid.accepted(docs, langid.fit(docs))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near copies: candidates from SimHash trees and MinHash bands, links by a Jaccard similarity of 0.8 on five-word shingles."""
    return simhash.distinct_documents(docs)


def drop_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of 50 words or more stay in the first document that has them."""
    return passages.remove_repeated(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Whole documents, each as often as its source's target takes it."""
    return mixing.mixed_documents(docs)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids under merge-dropout, checked by decoding."""
    return merges.encode(docs, PIECES, rate=0.1, seed=1)


STAGES = [
    ("language_id", identify_language),
    ("simhash_near_dedup", drop_near_duplicates),
    ("substring_dedup", drop_repeated_passages),
    ("source_mix", mix_sources),
    ("piece_encoding", encode_pieces),
]

#: The stages need hashes, trained models and a tokenizer that SQL doesn't have; tests compare them with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each stage's rows are written as Parquet in the shared folder and read again."""
    docs, last = table(spark, sf_dir, "documents"), None
    for name, stage in STAGES:
        out = fresh_dir(spark, f"pipeline-{name}")
        stage(spark, docs, sf_dir).write.parquet(out)
        if last:
            remove_dir(spark, last)
        docs, last = spark.read.parquet(out), out
    return docs
