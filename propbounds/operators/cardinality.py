"""Counting distinct values by entity and property, and the histogram of the counts.

``COUNTS(type, p, entity, v)`` and ``HISTO(type, p, v, freq)``. One pass serves every property of
every type: what a loop over predicates would do is a grouping key here. ``type`` is null for
unqualified counts.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from propbounds.operators.kb import KnowledgeBase
from propbounds.operators.normalise import as_set, rewrite


def _chosen(typed: DataFrame, context) -> DataFrame:
    names = [context] if isinstance(context, str) else list(context)
    return typed.where(F.col("type").isin(*names)) if names else typed


def typed_entities(kb: KnowledgeBase, context=()) -> DataFrame:
    """``(entity, type)`` of a normalised base; an empty context means every type."""
    return _chosen(kb.typed(), context).select(F.col("s").alias("entity"), "type")


def count_values(
    kb: KnowledgeBase,
    context: str | Sequence[str] | None = (),
    typing: str = "clique",
    domain: str = "typed",
    structural: bool = False,
    raw: KnowledgeBase | None = None,
    groups: DataFrame | None = None,
    zero_fill: bool = False,
) -> DataFrame:
    """Counts over a normalised ``kb``.

    ``context`` is a type, several, all (empty) or None for unqualified counts. ``typing="member"``
    counts only triples of subjects typed before rewriting; it needs the ``raw`` base and its
    ``groups``. ``domain="all_subjects"`` counts every subject of the properties in use by a type.
    """
    if typing == "member" and context is not None:
        counts = _member_counts(raw, groups, context, structural)
    else:
        counts = (
            kb.facts(structural)
            .groupBy("s", "p")
            .agg(F.count(F.lit(1)).alias("v"))
            .select(F.col("s").alias("entity"), "p", "v")
        )
        if context is None:
            counts = counts.select(F.lit(None).cast("string").alias("type"), "p", "entity", "v")
        elif domain == "all_subjects":
            used = _chosen(kb.predicates_of(), context)
            counts = counts.join(F.broadcast(used), "p").select("type", "p", "entity", "v")
        else:
            counts = counts.join(typed_entities(kb, context), "entity").select("type", "p", "entity", "v")
    if zero_fill and context is not None:
        counts = counts.unionByName(zero_counts(kb, counts, context))
    return counts


def _member_counts(raw: KnowledgeBase, groups: DataFrame | None, context, structural: bool) -> DataFrame:
    typed = _chosen(raw.typed(), context)
    facts = raw.facts(structural).join(typed, "s")
    if groups is not None:
        facts = rewrite(facts, groups)
    distinct = facts.repartition("s").dropDuplicates(["type", "s", "p", "o", "o_kind", "o_datatype", "o_lang"])
    return (
        distinct.groupBy("type", "s", "p").agg(F.count(F.lit(1)).alias("v")).select("type", "p", F.col("s").alias("entity"), "v")
    )


def zero_counts(kb: KnowledgeBase, counts: DataFrame, context=()) -> DataFrame:
    """Rows with ``v = 0`` for typed entities that lack a property which their type uses."""
    used = counts.select("type", "p").distinct()
    grid = typed_entities(kb, context).join(F.broadcast(used), "type")
    missing = grid.join(counts.select("type", "p", "entity"), ["type", "p", "entity"], "left_anti")
    return missing.select("type", "p", "entity", F.lit(0).cast("long").alias("v"))


def histogram(counts: DataFrame) -> DataFrame:
    return counts.groupBy("type", "p", "v").agg(F.count(F.lit(1)).alias("freq"))


def zero_histogram(histo: DataFrame, typed: DataFrame) -> DataFrame:
    """Adds the zeros by arithmetic: entities of the type less those that have the property."""
    sizes = typed.groupBy("type").agg(F.count(F.lit(1)).alias("_size"))
    zeros = (
        histo.where("v > 0")
        .groupBy("type", "p")
        .agg(F.sum("freq").alias("_with"))
        .join(F.broadcast(sizes), "type")
        .where(F.col("_size") > F.col("_with"))
        .select("type", "p", F.lit(0).cast("long").alias("v"), (F.col("_size") - F.col("_with")).alias("freq"))
    )
    return histo.where("v > 0").unionByName(zeros)


def count_plain(kb: KnowledgeBase, type_: str) -> DataFrame:
    """The naive baseline: every name an entity of its own, values counted by COUNT DISTINCT."""
    term = F.struct("o", "o_kind", "o_datatype", "o_lang")
    typed = kb.typed().where(F.col("type") == type_)
    return (
        kb.facts()
        .join(typed, "s")
        .groupBy("type", "p", F.col("s").alias("entity"))
        .agg(F.count_distinct(term).alias("v"))
    )


def instances(kb: KnowledgeBase, type_: str) -> int | DataFrame:
    return typed_entities(kb, type_).agg(F.count_distinct("entity").alias("n"))


#: Up to these estimates, by index bits from 4 on, counting empty registers is the better estimate (HLL++).
LINEAR_UP_TO = (10, 20, 40, 80, 220, 400, 900, 1800, 3100, 6500, 11500, 20000, 50000, 120000, 350000)


def _index_bits(rsd: float) -> int:
    """Index bits for a relative standard deviation, as ``approx_count_distinct`` chooses them."""
    bits = math.ceil(2 * math.log(1.106 / rsd) / math.log(2))
    if bits < 4:
        raise ValueError(f"rsd {rsd} leaves fewer than 4 index bits")
    return bits


def _estimated(bits: int):
    """Number of distinct values from ``_used`` registers, ``_z`` the sum of 2 to the power of less their ranks.

    Linear counting as in ``approx_count_distinct``. Beyond its reach the raw estimate with the share
    of empty registers put in as a series, which needs no table of measured biases.
    """
    m = 1 << bits
    empty = (F.lit(m) - F.col("_used")).cast("double")
    reach = LINEAR_UP_TO[bits - 4] if bits < 19 else 2.5 * m
    linear = F.lit(float(m)) * F.log(F.lit(float(m)) / empty)
    x = empty / m
    sigma = x
    for k in range(1, bits + 8):
        sigma = sigma + F.pow(x, F.lit(float(1 << k))) * float(1 << (k - 1))
    raw = F.lit(m * m / (2 * math.log(2))) / (F.lit(float(m)) * sigma + F.col("_z"))
    return F.round(F.when((empty > 0) & (linear <= reach), linear).otherwise(raw)).cast("long")


def approx_counts(kb: KnowledgeBase, type_: str, rsd: float = 0.01) -> DataFrame:
    """Distinct values by sketch, for properties with very many values an entity.

    A sketch is held as rows, one for each register in use and its rank: an entity with few values takes few rows, not
    the whole array of registers (13 KB at 0.01), and none more than its registers. Values are hashed
    before they are dealt by subject; registers, counts and types use that one exchange, in which no row is sorted.
    """
    bits = _index_bits(rsd)
    typed = kb.typed().where(F.col("type") == type_)
    h = F.xxhash64("o")
    tail = F.shiftleft(h, bits).bitwiseOR(F.lit(1 << (bits - 1)).cast("long"))
    cells = kb.facts().where(F.col("o").isNotNull()).select(
        "s", "p", F.shiftrightunsigned(h, 64 - bits).cast("int").alias("_cell"), (F.lit(65) - F.length(F.bin(tail))).cast("int").alias("_rank")
    )
    return (
        cells.repartition("s")
        .groupBy("s", "p", "_cell")
        .agg(F.max("_rank").alias("_rank"))
        .groupBy("s", "p")
        .agg(F.count(F.lit(1)).alias("_used"), F.sum(F.pow(F.lit(2.0), -F.col("_rank"))).alias("_z"))
        .join(typed.hint("shuffle_hash"), "s")
        .select("type", "p", F.col("s").alias("entity"), _estimated(bits).alias("v"))
    )


def distinct_kb(kb: KnowledgeBase) -> KnowledgeBase:
    """The unnormalised base as a set, axioms left out of nothing."""
    return kb.with_triples(as_set(kb.triples))
