"""Corpus pipeline over the documents table.

language ID -> near-duplicates -> secrets -> source mix -> pieces. Each stage takes
(spark, docs, sf_dir) and its predecessor's rows as ``docs``; all but the last return
the columns of documents. Repeated documents of the mix are encoded as often as they occur.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from sigsieve.llm import language_id, minhash_dedup, mixing, piece_lattice, secret_scan

#: Language models and piece searches aren't expressible in SQL; tests/llm holds the pipeline
#: against a brute-force version.
ORACLE_SQL = None


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a known language; texts without letters or unlike every language go."""
    return language_id.keep_identified(docs)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group, that of the smallest id."""
    return minhash_dedup.keep_one(docs)


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with found secrets masked."""
    return secret_scan.redact(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it."""
    return mixing.mix(docs)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Piece ids and the scores of the best segmentations of each document."""
    return piece_lattice.tokenise(docs)


STAGES = [
    ("language ID", identify_language),
    ("MinHash near-dedup", drop_near_duplicates),
    ("secret scans", mask_secrets),
    ("mixing sources to target weights", mix_sources),
    ("SentencePiece encoding and decoding", encode_pieces),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents after all stages."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
    return docs
