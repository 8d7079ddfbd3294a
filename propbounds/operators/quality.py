"""Completeness and consistency of properties under accepted constraints.

``open`` (the default) reads a missing value as incompleteness and a value too many as
inconsistency. ``strict`` wants every count within the bounds for the first and every positive
count for the second.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from propbounds.operators.cardinality import histogram, typed_entities
from propbounds.operators.kb import KnowledgeBase
from propbounds.operators.validate import single


def promote(patterns: DataFrame, decisions: DataFrame | None = None) -> DataFrame:
    """A reviewer's decisions turn patterns into constraints.

    ``decisions(type, p, accept, lower, upper)``: what is not accepted is rejected, and given ends
    replace the mined ones. Without decisions all patterns are accepted as they are.
    """
    if decisions is None:
        return patterns.withColumn("status", F.when(F.col("status") == "pattern", "constraint").otherwise(F.col("status")))
    d = decisions.select(
        F.col("type").alias("_t"), F.array("p").alias("_p"), "accept", F.col("lower").alias("_l"), F.col("upper").alias("_u")
    )
    same = F.col("type").eqNullSafe(F.col("_t")) & (F.col("properties") == F.col("_p"))
    status = (
        F.when(F.col("accept").isNull(), F.col("status")).when(F.col("accept"), "constraint").otherwise("rejected")
    )
    return (
        patterns.join(F.broadcast(d), same, "left")
        .withColumn("status", status)
        .withColumn("lower", F.coalesce("_l", "lower"))
        .withColumn("upper", F.coalesce("_u", "upper"))
        .drop("_t", "_p", "accept", "_l", "_u")
    )


def checks(kb: KnowledgeBase, counts: DataFrame, constraints: DataFrame, mode: str = "open") -> DataFrame:
    """``CHECKS``: entities, missing, below, above, complete and consistent for each property.

    All from the histogram: entities that lack a property are those of the type less those that
    have it, and a constrained property without any value is missing throughout.
    """
    if mode not in ("open", "strict"):
        raise ValueError(f"unknown mode {mode!r}")
    limits = single(constraints)
    sizes = typed_entities(kb).groupBy("type").agg(F.count(F.lit(1)).alias("entities"))
    v, freq = F.col("v"), F.col("freq")
    part = lambda which: F.coalesce(F.sum(F.when(which, freq)), F.lit(0))
    having = (
        histogram(counts)
        .join(limits, ["type", "p"])
        .groupBy("type", "p")
        .agg(F.sum("freq").alias("_with"), part(v < F.col("lower")).alias("_few"), part(v > F.col("upper")).alias("_many"))
    )
    none = F.lit(0).cast("long")
    missing = F.col("entities") - F.coalesce("_with", none)
    few, above = F.coalesce("_few", none), F.coalesce("_many", none)
    below = few + F.when(F.col("lower") > 0, missing).otherwise(none)
    complete, consistent = (below == 0, above == 0) if mode == "open" else ((below == 0) & (above == 0), (few == 0) & (above == 0))
    return (
        limits.join(sizes, "type")
        .join(having, ["type", "p"], "left")
        .select(
            "type", "p", "entities", missing.alias("missing"), below.alias("below"), above.alias("above"),
            complete.alias("complete"), consistent.alias("consistent"),
        )
    )


def ratios(found: DataFrame) -> DataFrame:
    return found.groupBy("type").agg(
        F.count(F.lit(1)).alias("n_props"),
        F.count_if("complete").alias("n_complete"),
        F.count_if("consistent").alias("n_consistent"),
    )


def shares(found: DataFrame) -> DataFrame:
    """The graded form: shares of entities that miss, fall short of or pass a bound."""
    return found.select(
        "type", "p", *[(F.col(c) / F.col("entities")).alias(c) for c in ("missing", "below", "above")]
    )


def grouping_report(found_violations: DataFrame) -> DataFrame:
    """Violations by type and property, by type, and in all."""
    return (
        found_violations.groupingSets([["type", "p"], ["type"], []], "type", "p")
        .agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("level"))
        .select("type", "p", "level", "n")
    )
