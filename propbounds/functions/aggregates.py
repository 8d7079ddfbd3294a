"""Functions for user queries: aggregates, a table function, SQL names and views."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from propbounds.operators import bounds as B
from propbounds.operators import cardinality, outliers
from propbounds.operators.kb import KnowledgeBase


def _inliers(v: pd.Series, rule: str) -> list[int] | None:
    v = v.dropna()
    if not len(v):
        return None
    if rule == "esd":
        mean = v.mean()
        sd = math.sqrt(((v - mean) ** 2).mean())
        lo, hi = mean - 3 * sd, mean + 3 * sd
    elif rule == "hampel":
        mid = v.median()
        mad = (v - mid).abs().median()
        lo, hi = mid - 3 * mad, mid + 3 * mad
    else:
        q1, q3 = v.quantile(0.25), v.quantile(0.75)
        lo, hi = q1 - 1.5 * (q3 - q1), q3 + 1.5 * (q3 - q1)
    kept = v[(v >= lo) & (v <= hi)]
    return [int(kept.min()), int(kept.max())] if len(kept) else None


def bounds_udaf(rule: str):
    """A grouped aggregate giving ``[lower, upper]`` of a column of counts, for ad-hoc grouping.

    It sees whole groups; over large ones use the histogram path instead.
    """

    def bounds(v: pd.Series) -> list[int]:
        from propbounds.functions.aggregates import _inliers

        return _inliers(v, rule)

    return F.pandas_udf(bounds, "array<long>")


def register_sql(spark: SparkSession) -> None:
    """SQL names: ``box_bounds``, ``esd_bounds``, ``hampel_bounds`` and ``format_bound``."""
    for name in ("box", "esd", "hampel"):
        spark.udf.register(f"{name}_bounds", bounds_udaf("boxplot" if name == "box" else name))
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION format_bound(p STRING, t STRING, a BIGINT, b BIGINT) RETURNS STRING "
        "RETURN concat('card({', p, '},', t, ')=(', a, ',', coalesce(cast(b AS STRING), '∞'), ')')"
    )


def register_views(kb: KnowledgeBase, type_: str, prefix: str) -> SparkSession:
    """Views ``<prefix>_triples, _cliques, _counts, _bounds`` for plain SQL."""
    spark = kb.triples.sparkSession
    g, groups = B.prepared(kb)
    counts = cardinality.count_values(g, type_)
    histo = cardinality.histogram(counts)
    kb.triples.createOrReplaceTempView(f"{prefix}_triples")
    if groups is None:
        groups = spark.createDataFrame([], "member string, rep string")
    groups.createOrReplaceTempView(f"{prefix}_cliques")
    counts.createOrReplaceTempView(f"{prefix}_counts")
    B.bounds_from(histo, outliers.summarise(histo)).createOrReplaceTempView(f"{prefix}_bounds")
    return spark


def register_table_functions(spark: SparkSession) -> None:
    """``parse_ntriples(line)`` as a table function."""
    from pyspark.sql.functions import udtf

    from propbounds.sources.ntriples import parse_one

    @udtf(returnType="s string, p string, o string, o_kind string")
    class ParseNTriples:
        def eval(self, line: str):
            found = parse_one(line)
            if found is not None:
                yield found["s"], found["p"], found["o"], found["o_kind"]

    spark.udtf.register("parse_ntriples", ParseNTriples)
