"""Checking a knowledge base against bounds that were accepted as constraints.

Missing values always count as zero here. Constraints are ``BOUNDS`` rows over one property.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from propbounds.operators.cardinality import typed_entities
from propbounds.operators.kb import KnowledgeBase

VIOLATIONS = ["type", "p", "entity", "v", "side"]


def single(constraints: DataFrame) -> DataFrame:
    """``(type, p, lower, upper)``: a bound over several properties holds for each of them."""
    return constraints.select("type", F.explode("properties").alias("p"), "lower", "upper")


def validate_all(kb: KnowledgeBase, counts: DataFrame, constraints: DataFrame) -> DataFrame:
    """Every violation of every constraint in one pass over the counts.

    What an entity has is compared with its limits; what it lacks is found from the set of its
    properties, so no row is made for an entity and a property that are in order.
    """
    limits = single(constraints)
    v, lower, upper = F.col("v"), F.col("lower"), F.col("upper")
    side = F.when(v < lower, "min").when(v > upper, "max")
    present = counts.join(limits, ["type", "p"]).withColumn("side", side).where("side IS NOT NULL").select(*VIOLATIONS)
    wanted = limits.where(lower > 0).groupBy("type").agg(F.collect_set("p").alias("wanted"))
    held = counts.join(limits.where(lower > 0).select("type", "p"), ["type", "p"], "left_semi")
    own = held.groupBy("type", "entity").agg(F.collect_set("p").alias("held"))
    lacking = F.array_except("wanted", F.coalesce("held", F.array().cast("array<string>")))
    missing = (
        typed_entities(kb)
        .join(wanted, "type")
        .join(own, ["type", "entity"], "left")
        .select("type", F.explode(lacking).alias("p"), "entity", F.lit(0).cast("long").alias("v"), F.lit("min").alias("side"))
    )
    return present.unionByName(missing)


def violations(kb: KnowledgeBase, property_: str, type_: str, bound: int, side: str) -> DataFrame:
    """One condition on one property: entities below a minimum or above a maximum."""
    values = kb.triples_of(property_).groupBy("s").agg(F.count(F.lit(1)).alias("v"))
    own = typed_entities(kb, type_).join(values.withColumnRenamed("s", "entity"), "entity", "left")
    v = F.coalesce(F.col("v"), F.lit(0)).cast("long")
    broken = v < bound if side == "min" else v > bound
    return own.where(broken).select(
        "type", F.lit(property_).alias("p"), "entity", v.alias("v"), F.lit(side).alias("side")
    )


def validate_each(kb: KnowledgeBase, constraints: DataFrame) -> DataFrame:
    """The baseline: one query a property and side, put together by union."""
    out = None
    for row in single(constraints).orderBy("type", "p").collect():
        for side, bound in (("min", row["lower"]), ("max", row["upper"])):
            if bound is None:
                continue
            one = violations(kb, row["p"], row["type"], bound, side)
            out = one if out is None else out.unionByName(one)
    return out


def bounds_lookup(counts: DataFrame, bounds: DataFrame) -> DataFrame:
    """Counts outside their bound: an equi join with a range condition."""
    limits = single(bounds).select(F.col("type").alias("_t"), F.col("p").alias("_p"), "lower", "upper")
    outside = (F.col("v") < F.col("lower")) | (F.col("v") > F.col("upper"))
    same = F.col("type").eqNullSafe(F.col("_t")) & (F.col("p") == F.col("_p"))
    return counts.join(limits, same & outside).select("type", "p", "entity", "v", "lower", "upper")
