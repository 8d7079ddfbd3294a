"""Univariate outlier rules over the histogram of counts.

Every statistic is computed from ``(v, freq)``: a rule sees distinct counts with weights, never a
row for each entity. ``SUMMARY`` has ``n, zeros, mean, sd, median, mad, q1, q3`` and the closed
interval ``[lo, hi]`` of the rule.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

GROUP = ["type", "p"]
QUARTILES = [0.25, 0.5, 0.75]


@dataclass(frozen=True)
class NoFilter:
    name = "none"

    def interval(self) -> tuple[Column, Column]:
        return F.lit(None).cast("double"), F.lit(None).cast("double")


@dataclass(frozen=True)
class ESD:
    """Within ``t`` standard deviations of the mean."""

    t: float = 3.0
    ddof: int = 0
    name = "esd"

    def interval(self) -> tuple[Column, Column]:
        return F.col("mean") - self.t * F.col("sd"), F.col("mean") + self.t * F.col("sd")


@dataclass(frozen=True)
class Hampel:
    """Within ``t`` median absolute deviations of the median."""

    t: float = 3.0
    mad_scale: float = 1.0
    name = "hampel"

    def interval(self) -> tuple[Column, Column]:
        reach = self.t * self.mad_scale * F.col("mad")
        return F.col("median") - reach, F.col("median") + reach


@dataclass(frozen=True)
class Boxplot:
    """Within ``c`` interquartile distances of the quartiles.

    ``approx`` takes quartiles from a sketch: counts fall into buckets whose ends grow by a constant
    factor, so a quartile is a count of the right rank but for a relative error of ``1 / approx``.
    """

    c: float = 1.5
    approx: int | None = None
    name = "boxplot"

    def interval(self) -> tuple[Column, Column]:
        reach = self.c * (F.col("q3") - F.col("q1"))
        return F.col("q1") - reach, F.col("q3") + reach


RULES = {r.name: r for r in (NoFilter(), ESD(), Hampel(), Boxplot())}


def _weighted(column: str, q: list[float]) -> Column:
    return F.percentile(F.col(column), F.array(*map(F.lit, q)), F.col("freq"))


def _sketched(histo: DataFrame, accuracy: int, q: list[float]) -> DataFrame:
    """``(_t, _p, _a)``: quantiles from buckets of growing width, weighted by the frequencies, zeros apart."""
    error = 1.0 / accuracy
    growth = (1 + error) / (1 - error)
    bucket = F.when(F.col("v") > 0, F.ceil(F.log("v") / F.lit(math.log(growth))).cast("long"))
    middle = F.when(F.col("_b").isNull(), F.lit(0.0)).otherwise(F.round(2 * F.pow(F.lit(growth), F.col("_b")) / (growth + 1)))
    w = W.partitionBy("type", "p").orderBy(F.col("_b").asc_nulls_first())
    ranked = (
        histo.groupBy("type", "p", bucket.alias("_b"))
        .agg(F.sum("freq").alias("_f"))
        .withColumn("_upto", F.sum("_f").over(w))
        .withColumn("_all", F.sum("_f").over(W.partitionBy("type", "p")))
    )
    at = lambda x: F.min(F.when(F.col("_upto") >= F.ceil(F.col("_all") * x), middle))
    return ranked.groupBy(F.col("type").alias("_t"), F.col("p").alias("_p")).agg(F.array(*map(at, q)).alias("_a"))


def summarise(histo: DataFrame, rule=Boxplot()) -> DataFrame:  # noqa: B008
    """``SUMMARY`` by type and property; deviations are taken in a second pass over the histogram."""
    approx = getattr(rule, "approx", None)
    first = histo.groupBy(*GROUP).agg(
        F.sum("freq").alias("n"),
        F.coalesce(F.sum(F.when(F.col("v") == 0, F.col("freq"))), F.lit(0)).alias("zeros"),
        (F.sum(F.col("v") * F.col("freq")) / F.sum("freq")).alias("mean"),
        *([] if approx else [_weighted("v", QUARTILES).alias("_q")]),
    )
    if approx:
        same = F.col("type").eqNullSafe(F.col("_t")) & (F.col("p") == F.col("_p"))
        first = first.join(_sketched(histo, approx, QUARTILES), same).withColumnRenamed("_a", "_q")
    first = first.select(
        *GROUP, "n", "zeros", "mean",
        F.get("_q", 1).cast("double").alias("median"),
        F.get("_q", 0).cast("double").alias("q1"),
        F.get("_q", 2).cast("double").alias("q3"),
    )
    ddof = getattr(rule, "ddof", 0)
    around = histo.join(
        F.broadcast(first.select(F.col("type").alias("_t"), F.col("p").alias("_p"), "mean", "median")),
        F.col("type").eqNullSafe(F.col("_t")) & (F.col("p") == F.col("_p")),
    ).withColumn("_off", F.abs(F.col("v") - F.col("median")))
    second = around.groupBy(*GROUP).agg(
        F.sqrt(
            F.sum(F.col("freq") * F.pow(F.col("v") - F.col("mean"), 2)) / F.greatest(F.sum("freq") - ddof, F.lit(1))
        ).alias("sd"),
        F.percentile(F.col("_off"), F.lit(0.5), F.col("freq")).alias("mad"),
    )
    joined = first.alias("f").join(
        second.alias("g"), F.col("f.type").eqNullSafe(F.col("g.type")) & (F.col("f.p") == F.col("g.p"))
    )
    lo, hi = rule.interval()
    return joined.select("f.type", "f.p", "n", "zeros", "mean", "sd", "median", "mad", "q1", "q3").select(
        "*", lo.alias("lo"), hi.alias("hi")
    )


def flag(counts: DataFrame, summary: DataFrame) -> DataFrame:
    """Counts with ``lo, hi`` and ``outlier``; the small side is one row a property."""
    edges = summary.select(F.col("type").alias("_t"), F.col("p").alias("_p"), "lo", "hi")
    out = counts.join(F.broadcast(edges), F.col("type").eqNullSafe(F.col("_t")) & (F.col("p") == F.col("_p"))).drop("_t", "_p")
    return out.withColumn("outlier", F.coalesce((F.col("v") < F.col("lo")) | (F.col("v") > F.col("hi")), F.lit(False)))


def outlier_entities(counts: DataFrame, summary: DataFrame, k: int) -> DataFrame:
    """The ``k`` entities farthest up among those that the rule drops."""
    return (
        flag(counts, summary)
        .where("outlier")
        .select("type", "p", "entity", "v")
        .orderBy(F.desc("v"), "type", "p", "entity")
        .limit(k)
    )
