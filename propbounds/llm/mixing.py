"""Mixing sources to target weights by capped water-filling.

Each source has a weight and a cap of ``max_epochs`` times its size. The budget is poured
by weight; a source that would pass its cap is clamped, and what it cannot take is poured
over the others by weight until none is above its cap. The level is found in closed form
over the sources sorted by cap and weight, so no loop runs over data.

A source whose target is ``e`` times its size gives ``floor(e)`` whole repetitions of every
document and a seeded part of one more: documents stand in the order of a seeded digest of
their id and are taken while their middle lies below what is wanted. The cut is found from
sums over digest ranges and then inside the one range that holds it, so no task sorts a
whole source.

Defined results: null texts have size 0; a null source is a source of its own, last in
order; sources of size 0 have target 0; an empty table gives an empty mix. Rows that share a
``doc_id`` are ordered by size, and rows equal in both are taken together or not at all.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from propbounds.llm.texts import n_words, table
from propbounds.plans.scratch import stored

WEIGHT_CYCLE = (5, 2, 1)
BUDGET = 1.5
MAX_EPOCHS = 2
SEED = "mix-1"
#: Hexadecimal digits of the digest that name a range: 16 ** 3 ranges of equal width.
RANGE_DIGITS = 3
#: A table of sources with at most so many rows is broadcast; above, it is joined by shuffle.
BROADCAST_SOURCES = 200_000


def seeded_key(doc_id: Column, seed: str = SEED) -> Column:
    return F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit(""))))


def cyclic_weights(sources: DataFrame, cycle=WEIGHT_CYCLE) -> DataFrame:
    """Adds ``weight``: the cycle's values over sources by code point, null last."""
    rank = F.row_number().over(W.orderBy(F.asc_nulls_last("source")))
    return sources.withColumn("weight", F.get(F.array(*map(F.lit, cycle)), (rank - 1) % len(cycle)).cast("double"))


def water_fill(sources: DataFrame, budget: float = BUDGET, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """``(source, source_size, weight)`` → adds ``target``. One row per source."""
    order = [F.col("_ratio").asc(), F.asc_nulls_last("source")]
    below = W.orderBy(*order).rowsBetween(W.unboundedPreceding, -1)
    above = W.orderBy(*order).rowsBetween(0, W.unboundedFollowing)
    everything = W.partitionBy()
    filled = (
        sources.withColumn("_cap", (F.col("source_size") * max_epochs).cast("double"))
        .withColumn("_ratio", F.col("_cap") / F.col("weight"))
        .withColumn("_pool", F.sum("source_size").over(everything).cast("double") * budget)
        .withColumn(
            "_level",
            (F.col("_pool") - F.coalesce(F.sum("_cap").over(below), F.lit(0.0))) / F.sum("weight").over(above),
        )
        .withColumn("_free", F.col("_level") < F.col("_ratio"))
        .withColumn("_final", F.max(F.when(F.col("_free"), F.col("_level"))).over(everything))
    )
    return filled.select(
        "source",
        "source_size",
        "weight",
        F.when(F.col("_free"), F.col("_final") * F.col("weight")).otherwise(F.col("_cap")).alias("target"),
    )


def _joined(docs: DataFrame, plan: DataFrame) -> DataFrame:
    plan = plan.withColumnRenamed("source", "_source")
    if plan.count() <= BROADCAST_SOURCES:
        plan = F.broadcast(plan)
    return docs.join(plan, docs["source"].eqNullSafe(plan["_source"])).drop("_source")


def _order() -> Column:
    return F.struct(
        F.col("_key"), F.coalesce(F.col("doc_id"), F.lit(-(2**63))).alias("_id"), F.col("size").alias("_size")
    )


def plan_mix(sizes: DataFrame, budget: float = BUDGET, max_epochs: int = MAX_EPOCHS, seed: str = SEED, weights=None) -> DataFrame:
    """One row per source: size, target, whole repetitions and the cut of the last one.

    ``sizes`` has ``doc_id``, ``source`` and ``size``; ``weights`` an optional DataFrame of
    ``source`` and ``weight``.
    """
    sources = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    if weights is None:
        sources = cyclic_weights(sources)
    else:
        given = weights.select(F.col("source").alias("_s"), F.col("weight").cast("double"))
        sources = sources.join(given, sources["source"].eqNullSafe(given["_s"])).drop("_s")
    plan = water_fill(sources, budget, max_epochs)
    plan = plan.withColumn(
        "whole", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")
    ).withColumn("_rest", F.col("target") - F.col("whole") * F.col("source_size"))
    plan = stored(plan.coalesce(1), "mix-sources")

    keyed = sizes.where(F.col("size") > 0).withColumn("_key", seeded_key(F.col("doc_id"), seed))
    keyed = keyed.withColumn("_range", F.substring("_key", 1, RANGE_DIGITS))
    running = W.partitionBy("source").orderBy("_range")
    ranges = (
        keyed.groupBy("source", "_range")
        .agg(F.sum("size").alias("_in"))
        .withColumn("_before", F.sum("_in").over(running) - F.col("_in"))
    )
    # The range in which the sum reaches what is wanted; each source has at most one.
    edge = (
        _joined(ranges, plan)
        .where((F.col("_before") < F.col("_rest")) & (F.col("_before") + F.col("_in") >= F.col("_rest")))
        .select(F.col("source").alias("_es"), F.col("_range").alias("_er"), "_before", "_rest")
    )
    inside = keyed.join(edge, keyed["source"].eqNullSafe(edge["_es"]) & (keyed["_range"] == edge["_er"]))
    within = W.partitionBy("source").orderBy("_key", "doc_id", "size").rowsBetween(W.unboundedPreceding, -1)
    taken = inside.withColumn("_cum", F.col("_before") + F.coalesce(F.sum("size").over(within), F.lit(0))).where(
        2 * F.col("_cum") + F.col("size") < 2 * F.col("_rest")
    )
    last = taken.groupBy("source").agg(F.max(_order()).alias("_last"))
    cuts = (
        edge.join(last, edge["_es"].eqNullSafe(last["source"]), "left")
        .select("_es", "_er", "_last")
    )
    return plan.join(cuts, plan["source"].eqNullSafe(cuts["_es"]), "left").select(
        plan["source"], "source_size", "target", "whole", F.col("_er").alias("edge"), F.col("_last").alias("last")
    )


def repetitions(docs: DataFrame, plan: DataFrame, seed: str = SEED) -> DataFrame:
    """Adds ``source_size``, ``target``, ``reps``; ``docs`` has ``doc_id, source, size``."""
    keyed = docs.withColumn("_key", seeded_key(F.col("doc_id"), seed))
    below = F.substring("_key", 1, RANGE_DIGITS) < F.col("edge")
    more = F.coalesce(below | (_order() <= F.col("last")), below, F.lit(False)) & (F.col("size") > 0)
    return (
        _joined(keyed, plan)
        .withColumn("reps", F.col("whole") + F.when(more, 1).otherwise(0))
        .drop("_key", "edge", "last", "whole")
    )


def mix(docs: DataFrame, seed: str = SEED, **options) -> DataFrame:
    """The mixture itself: every document as often as the mix takes it, all columns kept."""
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row")
    sized = docs.select(whole, "doc_id", "source", n_words(F.col("text")).alias("size"))
    plan = stored(plan_mix(stored(sized.drop("_row"), "mix-sizes"), seed=seed, **options), "mix-plan")
    mixed = repetitions(sized, plan, seed)
    copies = mixed.select("_row", F.explode(F.array_repeat(F.lit(0), F.col("reps").cast("int"))))
    return copies.select("_row.*")


def op1_mixing(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    sizes = stored(docs.select("doc_id", "source", n_words(F.col("text")).alias("size")), "mix-sizes")
    plan = stored(plan_mix(sizes), "mix-plan")
    return repetitions(sizes, plan).select(
        "doc_id", "size", "source_size", "target", (F.col("size") * F.col("reps")).alias("taken")
    )


OP1_SQL = r"""
WITH sized AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
         md5('mix-1:' || coalesce(CAST(doc_id AS VARCHAR), '')) AS k
  FROM documents),
sources AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM sized GROUP BY source),
weighted AS (
  SELECT *, CAST([5, 2, 1][1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3] AS DOUBLE) AS weight
  FROM sources),
caps AS (
  SELECT *, CAST(source_size * 2 AS DOUBLE) AS cap, CAST(source_size * 2 AS DOUBLE) / weight AS ratio,
         CAST(sum(source_size) OVER () AS DOUBLE) * 1.5 AS pool FROM weighted),
levels AS (
  SELECT *, (pool - coalesce(sum(cap) OVER (ORDER BY ratio, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0.0))
            / sum(weight) OVER (ORDER BY ratio, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level
  FROM caps),
targets AS (
  SELECT source, source_size,
         CASE WHEN level < ratio THEN max(CASE WHEN level < ratio THEN level END) OVER () * weight ELSE cap END AS target
  FROM levels),
wanted AS (
  SELECT *, CASE WHEN source_size > 0 THEN CAST(floor(target / source_size) AS BIGINT) ELSE 0 END AS whole FROM targets),
ordered AS (
  SELECT s.*, w.source_size, w.target, w.whole, w.target - w.whole * w.source_size AS rest,
         coalesce(sum(size) OVER (PARTITION BY s.source ORDER BY k, doc_id, size
                                  ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before
  FROM sized s JOIN wanted w ON s.source IS NOT DISTINCT FROM w.source)
SELECT doc_id, size, source_size, target,
       CAST(size * (whole + CASE WHEN size > 0 AND 2 * before + size < 2 * rest THEN 1 ELSE 0 END) AS BIGINT) AS taken
FROM ordered
"""
