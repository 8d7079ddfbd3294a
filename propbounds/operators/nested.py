"""The single-statement variant: normalising and counting of one property in one query.

The statement walks the trees of the equality axioms, takes the least member that each name
reaches, puts it in place of subjects and of objects, and counts the distinct pairs. It is run once for every property; that is how the slower variant is timed.
Triples and least neighbours are read from the tables once for all properties.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from propbounds.operators.bounds import filtered
from propbounds.operators.cardinality import histogram
from propbounds.operators.equality import TREES, axioms, bonds, cliques, least_neighbours, trees, unguarded
from propbounds.operators.kb import KnowledgeBase
from propbounds.operators.outliers import Boxplot
from propbounds.plans.scratch import stored

_WALK = TREES.strip() + """,
leader AS (SELECT tree.name, coalesce(above.rep, tree.root) AS chief FROM tree LEFT JOIN {above} AS above ON above.member = tree.root),
"""

STATEMENT = """
WITH RECURSIVE {walk}
held AS (SELECT s, o, o_kind, coalesce(o_datatype, '') AS dt, coalesce(o_lang, '') AS lang
         FROM {{triples}} WHERE p = {{property}}),
owner AS (SELECT DISTINCT t.s, coalesce(leader.chief, t.s) AS entity
          FROM {{triples}} t LEFT JOIN leader ON leader.name = t.s WHERE t.p = {{type_predicate}} AND t.o = {{type}}),
pairs AS (
  SELECT DISTINCT owner.entity, coalesce(leader.chief, held.o) AS value, held.o_kind, held.dt, held.lang
  FROM held JOIN owner ON held.s = owner.s
  LEFT JOIN leader ON held.o_kind <> 'literal' AND leader.name = held.o)
SELECT entity, count(*) AS v FROM pairs GROUP BY entity
"""

_CLOSURE = "leader AS (SELECT member AS name, rep AS chief FROM {closure}),"


def searched(kb: KnowledgeBase) -> dict[str, DataFrame]:
    """What the statement walks: least neighbours, and the cliques of those trees that axioms still link."""
    edges = stored(axioms(kb), "axioms")
    near = least_neighbours(edges)
    linked = stored(bonds(edges, trees(near)), "bonds")
    above = linked.select(F.col("a").alias("member"), F.col("b").alias("rep"))
    return {"near": near, "above": above if linked.isEmpty() else cliques(linked, "recursive")}


def nested_query(
    kb: KnowledgeBase, property_: str, type_: str, closure: DataFrame | None = None, walked: dict[str, DataFrame] | None = None
) -> DataFrame:
    """``(entity, v)`` of one property and type.

    With a ``closure`` (the cliques) the statement joins it instead of walking trees. A walk is
    done here, its result written to the shared folder; ``walked`` are tables to do it on. Without
    these, the triples of the property, the types and the axioms are read from the tables once.
    """
    spark = kb.triples.sparkSession
    if closure is None and walked is None:
        kb = kb.with_triples(stored(kb.triples.where(F.col("p").isin(property_, *kb.structural)), "nested-triples"))
        walked = searched(kb)
    triples = kb.triples.select("s", "p", "o", "o_kind", "o_datatype", "o_lang")
    values = {"triples": triples, "property": property_, "type": type_, "type_predicate": kb.type_predicate}
    if closure is not None:
        return spark.sql(STATEMENT.replace("{walk}", _CLOSURE).replace("{{", "{").replace("}}", "}"), closure=closure, **values)
    with unguarded(spark):
        return stored(spark.sql(STATEMENT.replace("{walk}", _WALK).replace("{{", "{").replace("}}", "}"), **walked, **values), "nested")


def mine_nested(kb: KnowledgeBase, type_: str, properties: list[str] | None = None, closure: DataFrame | None = None) -> DataFrame:
    """``COUNTS`` of a type, one statement a property: a loop on purpose."""
    kb = kb.with_triples(stored(kb.triples, "nested-triples"))
    if properties is None:
        properties = [r["p"] for r in kb.predicates_of(type_).select("p").orderBy("p").collect()]
    walked = searched(kb) if closure is None else None
    out = None
    for p in properties:
        one = nested_query(kb, p, type_, closure, walked).select(
            F.lit(type_).alias("type"), F.lit(p).alias("p"), "entity", "v"
        )
        out = one if out is None else out.unionByName(one)
    return out


def mine_nested_bounds(kb: KnowledgeBase, type_: str, outliers=Boxplot(), closure: DataFrame | None = None) -> DataFrame:  # noqa: B008
    """The whole slower variant: counts by statements, then the filter and the bounds, as ``mine`` gives them."""
    histo = stored(histogram(mine_nested(kb, type_, None, closure)), "nested-histogram")
    return filtered(histo, outliers)
