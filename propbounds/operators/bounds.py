"""Bounds: the whole mining pipeline, sets of properties, open upper ends and the text form.

``BOUNDS`` has ``type, properties, lower, upper, status, rule, support, inliers, outliers_below,
outliers_above, lo, hi``; a null ``upper`` means that none is known. ``status`` is ``pattern`` for what
was mined, ``empty`` where a rule kept nothing, and ``constraint`` or ``rejected`` after review.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from propbounds.operators import cardinality
from propbounds.operators.equality import axioms, cliques
from propbounds.operators.kb import KnowledgeBase
from propbounds.operators.normalise import as_set, normalise
from propbounds.operators.outliers import Boxplot, NoFilter, summarise
from propbounds.plans.scratch import stored

BOUNDS = ["type", "properties", "lower", "upper", "status", "rule", "support", "inliers", "outliers_below", "outliers_above", "lo", "hi"]


def bounds_from(histo: DataFrame, summary: DataFrame, rule_name: str = "boxplot", open_upper: str | tuple[str, int] = "never") -> DataFrame:
    """Smallest and largest inlier of every property, both in one aggregate."""
    edges = summary.select(F.col("type").alias("_t"), F.col("p").alias("_p"), "lo", "hi")
    inside = (F.coalesce(F.col("v") >= F.col("lo"), F.lit(True))) & F.coalesce(F.col("v") <= F.col("hi"), F.lit(True))
    found = (
        histo.join(F.broadcast(edges), F.col("type").eqNullSafe(F.col("_t")) & (F.col("p") == F.col("_p")))
        .groupBy("type", "p")
        .agg(
            F.min(F.when(inside, F.col("v"))).alias("lower"),
            F.max(F.when(inside, F.col("v"))).alias("upper"),
            F.sum("freq").alias("support"),
            F.coalesce(F.sum(F.when(inside, F.col("freq"))), F.lit(0)).alias("inliers"),
            F.coalesce(F.sum(F.when(F.col("v") < F.col("lo"), F.col("freq"))), F.lit(0)).alias("outliers_below"),
            F.coalesce(F.sum(F.when(F.col("v") > F.col("hi"), F.col("freq"))), F.lit(0)).alias("outliers_above"),
            F.first("lo").alias("lo"),
            F.first("hi").alias("hi"),
        )
    )
    return found.select(
        "type",
        F.array("p").alias("properties"),
        "lower",
        F.when(_is_open(open_upper), F.lit(None)).otherwise(F.col("upper")).alias("upper"),
        F.when(F.col("inliers") == 0, "empty").otherwise("pattern").alias("status"),
        F.lit(rule_name).alias("rule"),
        "support", "inliers", "outliers_below", "outliers_above", "lo", "hi",
    )


def unfiltered(histo: DataFrame, open_upper: str | tuple[str, int] = "never") -> DataFrame:
    """Bounds of all counts: one aggregate, without the statistics that a rule would need."""
    none = F.lit(None).cast("double")
    found = histo.groupBy("type", "p").agg(
        F.min("v").alias("lower"), F.max("v").alias("upper"), F.sum("freq").alias("support"), F.lit(0).cast("long").alias("outliers_above")
    )
    return found.select(
        "type", F.array("p").alias("properties"), "lower",
        F.when(_is_open(open_upper), F.lit(None)).otherwise(F.col("upper")).alias("upper"),
        F.lit("pattern").alias("status"), F.lit(NoFilter.name).alias("rule"), "support", F.col("support").alias("inliers"),
        F.lit(0).cast("long").alias("outliers_below"), "outliers_above", none.alias("lo"), none.alias("hi"),
    )


def filtered(histo: DataFrame, rule=Boxplot(), open_upper: str | tuple[str, int] = "never") -> DataFrame:  # noqa: B008
    """Bounds of a histogram under a rule."""
    if isinstance(rule, NoFilter):
        return unfiltered(histo, open_upper)
    return bounds_from(histo, summarise(histo, rule), rule.name, open_upper)


def _is_open(policy: str | tuple[str, int]) -> Column:
    """When the upper end counts as unknown: never, if anything lay above it, or with little support."""
    if policy == "never":
        return F.lit(False)
    if policy == "if_outliers_above":
        return F.col("outliers_above") > 0
    kind, least = policy
    if kind != "if_support_below":
        raise ValueError(f"unknown policy {policy!r}")
    return F.col("support") < least


def prepared(
    kb: KnowledgeBase, assumption: str = "una2", method: str = "auto", hub_salts: int | None = None
) -> tuple[KnowledgeBase, DataFrame | None]:
    """The base to count on, and its cliques if there are axioms.

    Axioms and cliques are small next to the triples and are used several times over, so each
    is written once. ``hub_salts`` deals the triples of every subject over so many tasks; None only those of heavy ones.
    """
    if assumption == "una":
        return kb.with_triples(as_set(kb.triples.where(~F.col("p").isin(*kb.equality)), hub_salts)), None
    if assumption != "una2":
        raise ValueError(f"unknown assumption {assumption!r}")
    pairs = stored(axioms(kb), "axioms") if kb.may_state_equality else None
    if pairs is None or not pairs.limit(1).count():
        return prepared(kb, "una", hub_salts=hub_salts)[0], None  # both joins fall away
    groups = stored(cliques(pairs, method), "cliques")
    return normalise(kb, groups, method=method, hub_salts=hub_salts), groups


def mined_histogram(
    kb: KnowledgeBase, context: str | Sequence[str] | None = (), *, assumption="una2", typing="clique", domain="typed",
    zero_fill=False, structural=False, method="auto", hub_salts=None,
) -> tuple[DataFrame, DataFrame]:
    """``(COUNTS, HISTO)`` of a base.

    The histogram is written once: statistics pass over it three times, and it has a few rows a
    property, whereas computing it reads every triple.
    """
    g, groups = prepared(kb, assumption, method, hub_salts)
    counts = cardinality.count_values(g, context, typing, domain, structural, raw=kb, groups=groups)
    histo = cardinality.histogram(counts)
    if zero_fill and context is not None:
        histo = cardinality.zero_histogram(histo, cardinality.typed_entities(g, context))
    return counts, stored(histo, "histogram")


def mine(
    kb: KnowledgeBase, context: str | Sequence[str] | None = (), *, assumption="una2", typing="clique", domain="typed",
    zero_fill=False, outliers=Boxplot(), open_upper="never", structural=False, method="auto", hub_salts=None,  # noqa: B008
) -> DataFrame:
    """Bounds of every property: of one type, several, all (the default), or unqualified (None)."""
    _, histo = mined_histogram(
        kb, context, assumption=assumption, typing=typing, domain=domain, zero_fill=zero_fill, structural=structural, method=method,
        hub_salts=hub_salts,
    )
    return filtered(histo, outliers, open_upper)


def mine_set(
    kb: KnowledgeBase, properties: Sequence[str], type_: str, mode: str = "each", *, assumption="una2", zero_fill=False,
    outliers=Boxplot(),  # noqa: B008
) -> DataFrame:
    """One bound for a set of properties.

    ``each``: every property lies within it (hull of the single bounds). ``total``: it bounds the
    number of values over all of them. ``present``: it bounds how many of them an entity uses.
    """
    g, _ = prepared(kb, assumption)
    g = g.with_triples(g.triples.where(F.col("p").isin(*properties, kb.type_predicate)))
    if mode == "each":
        histo = cardinality.histogram(cardinality.count_values(g, type_))
        if zero_fill:
            histo = cardinality.zero_histogram(histo, cardinality.typed_entities(g, type_))
        single = filtered(histo, outliers)
        return single.groupBy("type").agg(
            F.sort_array(F.flatten(F.collect_list("properties"))).alias("properties"),
            F.min("lower").alias("lower"),
            F.max("upper").alias("upper"),
            F.min("support").alias("support"),
        )
    counts = cardinality.count_values(g, type_)
    value = {"total": F.sum("v"), "present": F.count_distinct("p")}[mode]
    per_entity = counts.groupBy("type", "entity").agg(value.alias("v")).withColumn("p", F.lit("set"))
    histo = cardinality.histogram(per_entity)
    if zero_fill:
        histo = cardinality.zero_histogram(histo, cardinality.typed_entities(g, type_))
    found = filtered(histo, outliers)
    names = F.array(*[F.lit(p) for p in sorted(properties)])
    return found.select("type", names.alias("properties"), "lower", "upper", "support")


def compare_rules(histo: DataFrame, rules: Sequence) -> DataFrame:
    """The bounds that several rules give on one histogram."""
    out = None
    for rule in rules:
        one = filtered(histo, rule)
        out = one if out is None else out.unionByName(one)
    return out


def bound_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Properties whose bounds differ between two sets; null-safe on both sides."""
    left = a.select(F.col("type").alias("at"), F.col("properties").alias("ap"), F.col("lower").alias("lower_a"), F.col("upper").alias("upper_a"))
    right = b.select(F.col("type").alias("bt"), F.col("properties").alias("bp"), F.col("lower").alias("lower_b"), F.col("upper").alias("upper_b"))
    joined = left.join(right, F.col("at").eqNullSafe(F.col("bt")) & (F.col("ap") == F.col("bp")), "full_outer")
    return joined.where(
        ~F.col("lower_a").eqNullSafe(F.col("lower_b")) | ~F.col("upper_a").eqNullSafe(F.col("upper_b"))
    ).select(
        F.coalesce("at", "bt").alias("type"),
        F.coalesce("ap", "bp").alias("properties"),
        "lower_a", "upper_a", "lower_b", "upper_b",
    )


def format_bound(properties: str = "properties", type_: str = "type", lower: str = "lower", upper: str = "upper") -> Column:
    """``card({p},τ)=(a,b)``; the type is left out of unqualified bounds."""
    names = F.concat(F.lit("card({"), F.array_join(F.col(properties), ", "), F.lit("}"))
    kind = F.when(F.col(type_).isNull(), F.lit("")).otherwise(F.concat(F.lit(","), F.col(type_)))
    end = F.coalesce(F.col(upper).cast("string"), F.lit("∞"))
    return F.concat(names, kind, F.lit(")=("), F.col(lower).cast("string"), F.lit(","), end, F.lit(")"))


_STATEMENT = r"^\s*card\(\{([^}]*)\}\s*(?:,\s*([^)\s]+)\s*)?\)\s*=\s*\(\s*(\d+)\s*,\s*(\d+|∞)\s*\)\s*\.?\s*$"


def parse_bound(text: DataFrame, column: str = "text") -> DataFrame:
    """Text statements → ``type, properties, lower, upper``; what is no statement gives no row."""
    part = lambda k: F.regexp_extract(F.col(column), _STATEMENT, k)
    kind = part(2)
    return text.where(F.col(column).rlike(_STATEMENT)).select(
        F.when(kind == "", F.lit(None)).otherwise(kind).alias("type"),
        F.transform(F.split(part(1), ","), lambda x: F.trim(x)).alias("properties"),
        part(3).cast("long").alias("lower"),
        F.when(part(4) == "∞", F.lit(None)).otherwise(part(4)).cast("long").alias("upper"),
    )
