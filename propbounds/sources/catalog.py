"""Reading the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TABLES = (
    "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations"
).split()


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


class Tables:
    """The tables of one folder, read when first asked for."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir
        self._held: dict[str, DataFrame] = {}

    def __getitem__(self, name: str) -> DataFrame:
        if name not in self._held:
            self._held[name] = read_table(self.spark, self.sf_dir, name)
        return self._held[name]

    def sql(self, query: str) -> DataFrame:
        """SQL whose ``{table}`` names stand for tables of the folder."""
        used = {t: self[t] for t in TABLES if "{" + t + "}" in query}
        return self.spark.sql(query, **used)
