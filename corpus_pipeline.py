"""The corpus pipeline: stages over documents, each written as Parquet and reread as the next one's input."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from treesearch.llm import language, minhash, mixing, pieces, suffix_dedup
from treesearch.llm.common import materialize, table

#: Below this mean probability the network is at odds with itself over most of a text.
LEAST_LANGUAGE_SCORE = 0.3
SHINGLE_WORDS = 5
#: Bytes of a repeated passage; some 25 words.
LEAST_PASSAGE = 150


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose language is undecided, or held by less than ``LEAST_LANGUAGE_SCORE``, go."""
    return language.keep_identified(docs, LEAST_LANGUAGE_SCORE)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates the smallest doc_id stays; rows without a doc_id stay."""
    return minhash.keep_first(docs, SHINGLE_WORDS)


def cut_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages that stand in a document of smaller doc_id are cut out; a row of which nothing is left goes."""
    return suffix_dedup.without_repeats(docs, LEAST_PASSAGE)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each row as often as the mix takes it, in whole copies."""
    return mixing.mixed(docs)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sampled pieces of each text, with the digest of what they decode to."""
    return pieces.round_trip(docs)


STAGES = [
    ("language", identify_language),
    ("near_dedup", drop_near_duplicates),
    ("suffix_dedup", cut_repeated_passages),
    ("mixing", mix_sources),
    ("sentencepiece", encode_pieces),
]
#: Sampling, the network and the sort of suffixes have no SQL form; the tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = materialize(docs, f"pipeline-{name}")
    return docs
