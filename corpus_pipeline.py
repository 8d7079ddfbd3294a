"""A training-corpus pipeline over the ``documents`` table.

Every stage works on all that the one before it kept: documents whose language is not
identified go, of identical texts the row with the largest id stays, of near copies one
document stays, sources are mixed to target weights (so documents repeat or drop out), and
what is left is encoded into SentencePiece ids.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from propbounds.llm import exact_dedup, language_id, mixing, ngram_join, sentence_pieces
from propbounds.plans.scratch import stored
from propbounds.plans.shipping import make_importable


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    make_importable(spark)
    return language_id.accepted(docs)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    make_importable(spark)
    return exact_dedup.keep_first_copies(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    make_importable(spark)
    return ngram_join.one_of_each(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    make_importable(spark)
    return mixing.mix(docs)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """``doc_id, source, n_pieces, ids`` for every row of the mix."""
    make_importable(spark)
    encoded = sentence_pieces.encode_documents(docs.select("doc_id", "source", "text"))
    return encoded.select("doc_id", "source", F.size("ids").cast("long").alias("n_pieces"), "ids")


STAGES = [
    ("language_id", identify_language),
    ("exact_dedup", drop_copies),
    ("ngram_join", drop_near_copies),
    ("mixing", mix_sources),
    ("sentence_pieces", encode_pieces),
]

#: Compression, near-copy components and merges of pieces are beyond SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = stored(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
