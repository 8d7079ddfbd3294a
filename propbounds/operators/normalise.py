"""Rewriting by equality: members are replaced by their clique's representative.

The result is a derived plan. The stored triples are read, never written; ``materialise``
writes a new copy for those who want the in-place baseline.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from propbounds.operators.equality import axioms, cliques
from propbounds.operators.kb import KnowledgeBase
from propbounds.plans.scratch import stored
from propbounds.sources.mapping import COLUMNS

#: Members of cliques that are broadcast to the triples; more are joined by shuffle.
BROADCAST_MEMBERS = 500_000

#: Where the tables read have this size or more, triples are looked through for heavy subjects before they are dealt by subject.
LOOK_FROM_BYTES = 4 << 30
#: What Spark takes for the size of a source that does not tell it.
UNKNOWN_BYTES = (1 << 63) - 1
#: A subject with this share of all triples is heavy, so at most its reciprocal are.
HEAVY_SHARE = 0.001
#: Tasks that a heavy subject is dealt over.
HEAVY_SALTS = 256


def rewrite(triples: DataFrame, groups: DataFrame, sides=("s", "o"), limit: int = BROADCAST_MEMBERS, predicates: bool = False) -> DataFrame:
    """Apply the subject rule, the object rule or both. Literals are never rewritten.

    Literal objects take no part in the object join, so they cannot be matched by a member of equal
    text: their join key is null where cliques are broadcast. Where both sides are shuffled, one null key would
    bring all literals to one task, so they are dealt by a hash instead and the condition shuts them out.
    """
    small = groups.limit(limit + 1).count() <= limit
    out = triples
    wanted = [*sides, *(["p"] if predicates else [])]
    entity = F.col("o_kind").isin("iri", "bnode")
    for side in wanted:
        key = F.col(side)
        if side == "o":
            key = F.when(entity, F.col("o"))
            key = key if small else key.otherwise(F.xxhash64("s", "p", "o").cast("string"))
        named = groups.select(F.col("member").alias("_member"), F.col("rep").alias("_rep"))
        same = F.col("_key") == F.col("_member")
        out = (
            out.withColumn("_key", key)
            .join(F.broadcast(named) if small else named, same & entity if side == "o" and not small else same, "left")
            .withColumn(side, F.coalesce("_rep", side))
            .drop("_key", "_member", "_rep")
        )
    return out.select(*triples.columns)


def heavy_subjects(triples: DataFrame, share: float = HEAVY_SHARE, part: float = 0.01, seed: int = 0) -> list[str]:
    """Subjects that hold about ``share`` of all triples or more, at most ``2 / share`` of them.

    They are found in a seeded ``part`` of the triples. This only decides how work is dealt: a subject that is missed or
    named needlessly changes no result.
    """
    drawn = stored(triples.select("s").sample(part, seed).groupBy("s").agg(F.count(F.lit(1)).alias("n")), "subjects")
    least = max(2, share * (drawn.agg(F.sum("n")).first()[0] or 0))
    return [r["s"] for r in drawn.where(F.col("n") >= least).orderBy(F.desc("n"), "s").limit(int(2 / share)).collect()]


def _source_bytes(df: DataFrame) -> int:
    """Size of the tables that a plan reads, as far as Spark knows it; estimates further up multiply with every join."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    sizes = [int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size())]
    return sum(n for n in sizes if n < UNKNOWN_BYTES)


def as_set(triples: DataFrame, hub_salts: int | None = 1, heavy: list[str] | None = None) -> DataFrame:
    """Distinct triples, clustered by subject so that counting by subject needs no new exchange.

    Where single subjects hold a large share of all triples, they are dealt over several tasks by their objects; counting
    then adds up partial counts. ``hub_salts`` above one deals every subject so; None deals the ``heavy`` ones, which are
    looked for where they are not given and the tables read have ``LOOK_FROM_BYTES`` or more.
    """
    if hub_salts is None:
        if heavy is None:
            heavy = heavy_subjects(triples) if _source_bytes(triples) >= LOOK_FROM_BYTES else []
        salt = F.when(F.col("s").isin(*heavy), F.pmod(F.xxhash64("p", "o"), F.lit(HEAVY_SALTS))).otherwise(0) if heavy else None
    else:
        salt = F.pmod(F.xxhash64("p", "o"), F.lit(hub_salts)) if hub_salts > 1 else None
    if salt is None:
        return triples.repartition("s").dropDuplicates(COLUMNS)
    return triples.withColumn("_salt", salt).repartition("s", "_salt").dropDuplicates([*COLUMNS, "_salt"]).drop("_salt")


def normalise(
    kb: KnowledgeBase,
    groups: DataFrame | None = None,
    sides=("s", "o"),
    drop_axioms: bool = True,
    method: str = "auto",
    materialise: str | None = None,
    predicates: bool = False,
    hub_salts: int | None = None,
) -> KnowledgeBase:
    """The knowledge base after reduction on equality; without axioms, its set of triples."""
    stated = F.col("p").isin(*kb.equality)
    facts = kb.triples.where(~stated) if drop_axioms else kb.triples
    if groups is None:
        pairs = stored(axioms(kb), "axioms")
        groups = stored(cliques(pairs, method), "cliques") if pairs.limit(1).count() else None
    heavy = None
    if groups is not None:
        if hub_salts is None:
            by_subject = rewrite(facts, groups, [x for x in sides if x == "s"])
            heavy = heavy_subjects(by_subject) if _source_bytes(facts) >= LOOK_FROM_BYTES else []
        facts = rewrite(facts, groups, sides, predicates=predicates)
    facts = as_set(facts, hub_salts, heavy)
    if materialise is not None:
        facts.write.mode("errorifexists").partitionBy("p").parquet(materialise)
        facts = facts.sparkSession.read.parquet(materialise).select(*COLUMNS)
    return replace(kb, triples=facts)


def of_type(kb: KnowledgeBase, type_: str, structural: bool = True) -> DataFrame:
    """The triples of instances of a type."""
    typed = kb.typed().where(F.col("type") == type_)
    return kb.facts(structural).join(typed, "s", "left_semi")


def rewrite_stats(kb: KnowledgeBase, after: KnowledgeBase, type_: str) -> DataFrame:
    """Triples of a type before and after rewriting, both without the axioms."""
    stated = F.col("p").isin(*kb.equality)
    count = lambda k, name: (
        of_type(k, type_).where(~stated).dropDuplicates(COLUMNS).agg(F.count(F.lit(1)).alias(name))
    )
    return (
        count(kb, "before").select(F.lit(type_).alias("type"), "before")
        .join(count(after, "after").select(F.lit(type_).alias("type"), "after"), "type")
    )


def diff(before: KnowledgeBase, after: KnowledgeBase) -> DataFrame:
    """Triples that rewriting took away and triples that it brought."""
    stated = F.col("p").isin(*before.equality)
    a = before.triples.where(~stated).select("s", "p", "o").distinct()
    b = after.triples.where(~stated).select("s", "p", "o").distinct()
    gone = a.exceptAll(b).withColumn("change", F.lit("removed"))
    return gone.unionByName(b.exceptAll(a).withColumn("change", F.lit("added")))
