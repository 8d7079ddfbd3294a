"""Exports of bounds as shape constraints and ontology restrictions, and schema graphs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from propbounds.operators.kb import KnowledgeBase
from propbounds.operators.validate import single


def to_shapes(bounds: DataFrame, prefix: str = "kb") -> DataFrame:
    """One property shape a row, in the syntax of the public shape constraint language."""
    name = lambda c: F.concat(F.lit(f"{prefix}:"), F.col(c))
    most = F.when(F.col("upper").isNotNull(), F.concat(F.lit("; sh:maxCount "), F.col("upper").cast("string"))).otherwise("")
    shape = F.concat(
        name("type"), F.lit("Shape a sh:NodeShape; sh:targetClass "), name("type"), F.lit("; sh:property [ sh:path "),
        name("p"), F.lit("; sh:minCount "), F.col("lower").cast("string"), most, F.lit(" ] ."),
    )
    return single(bounds.where("type IS NOT NULL")).select("type", "p", shape.alias("shape"))


def to_restrictions(bounds: DataFrame, prefix: str = "kb") -> DataFrame:
    """One cardinality restriction of the public ontology language for each end of each bound."""
    one = single(bounds.where("type IS NOT NULL"))
    ends = one.select(
        "type", "p",
        F.explode(
            F.array(
                F.struct(F.lit("minCardinality").alias("kind"), F.col("lower").alias("n")),
                F.struct(F.lit("maxCardinality").alias("kind"), F.col("upper").alias("n")),
            )
        ).alias("e"),
    ).where("e.n IS NOT NULL")
    text = F.format_string(
        f"{prefix}:%s rdfs:subClassOf [ a owl:Restriction; owl:onProperty {prefix}:%s; owl:%s %d ] .",
        "type", "p", "e.kind", "e.n",
    )
    return ends.select("type", "p", F.col("e.kind").alias("kind"), text.alias("axiom"))


def schema_graph(kb: KnowledgeBase, bounds: DataFrame) -> DataFrame:
    """Edges from type to type by property, with the bounds of the property."""
    typed = kb.typed()
    edges = (
        kb.facts()
        .where(F.col("o_kind").isin("iri", "bnode"))
        .select("s", "p", "o")
        .join(typed, "s")
        .join(typed.select(F.col("s").alias("o"), F.col("type").alias("target")), "o")
        .select("type", "p", "target")
        .distinct()
    )
    return edges.join(F.broadcast(single(bounds)), ["type", "p"]).select("type", "p", "target", "lower", "upper")
