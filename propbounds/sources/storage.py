"""Saving and loading triples in the layouts that mining profits from."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from propbounds.operators.kb import KnowledgeBase
from propbounds.sources.mapping import COLUMNS, TRIPLES


def save(kb: KnowledgeBase, path: str, format: str = "parquet", by_predicate: bool = True) -> None:
    """Triples clustered by subject, one folder a predicate: a property's scan reads nothing else."""
    clustered = kb.triples.sortWithinPartitions("p", "s") if by_predicate else kb.triples
    writer = clustered.write.format(format)
    if by_predicate:
        writer = writer.partitionBy("p")
    if format == "csv":
        writer = writer.option("header", True).option("escape", '"').option("multiLine", True)
    writer.save(path)


def load(spark: SparkSession, path: str, format: str = "parquet") -> KnowledgeBase:
    reader = spark.read.format(format)
    if format in ("json", "csv"):
        reader = reader.schema(TRIPLES)
    if format == "csv":
        reader = reader.option("header", True).option("escape", '"').option("multiLine", True)
    return KnowledgeBase(reader.load(path).select(*COLUMNS))


def save_bucketed(triples: DataFrame, table: str, buckets: int) -> None:
    """A table bucketed by subject: counting by subject then needs no exchange at all."""
    triples.write.bucketBy(buckets, "s").sortBy("s", "p").mode("overwrite").format("parquet").saveAsTable(table)
