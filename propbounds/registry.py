"""Queries of the engine and their DuckDB counterparts.

One entry for each method, variant, baseline, measure, workload and supporting operator.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from propbounds import oracle, workloads
from propbounds.functions import aggregates
from propbounds.operators import bounds as B
from propbounds.operators import cardinality, equality, nested, outliers, quality, shapes, validate
from propbounds.operators.normalise import diff, normalise, rewrite_stats
from propbounds.plans.dictionary import decode, encode
from propbounds.plans.scratch import checkpoint_dir
from propbounds.sources import ntriples
from propbounds.sources.catalog import Tables, read_table
from propbounds.sources.kbs import load_kb
from propbounds.streaming import events as streams

Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_ORACLES: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    _QUERIES[name] = query
    if sql is not None:
        _ORACLES[name] = sql


def flat(found: DataFrame) -> DataFrame:
    """BOUNDS with its one property as a plain column and rounded interval ends."""
    return found.select(
        "type", F.get("properties", 0).alias("p"), "lower", "upper", "status", "rule", "support", "inliers",
        "outliers_below", "outliers_above", F.round("lo", 6).alias("lo"), F.round("hi", 6).alias("hi"),
    )


def _in(props) -> str:
    return ", ".join(f"'{p}'" for p in props)


# --- vocabulary, axioms, cliques -------------------------------------------------------------

add(
    "predicates_part",
    lambda s, d: load_kb(s, d, "part").predicates_of("Part"),
    oracle.triples("part")
    + "ty AS (SELECT DISTINCT s, o AS type FROM t WHERE p = 'type') "
    "SELECT DISTINCT ty.type, t.p FROM t JOIN ty ON ty.s = t.s WHERE t.p NOT IN ('type', 'equals')",
)
add(
    "triples_of_suppliedby",
    lambda s, d: load_kb(s, d, "part").triples_of("suppliedBy").select("s", "p", "o").distinct(),
    oracle.triples("part") + "x AS (SELECT 1) SELECT DISTINCT s, p, o FROM t WHERE p = 'suppliedBy'",
)
for _kb in ("commerce", "catalogue", "corpus", "web", "dialogue", "activity"):
    add(
        f"kb_profile_{_kb}",
        lambda s, d, k=_kb: load_kb(s, d, k).profile(),
        oracle.triples(_kb)
        + "x AS (SELECT 1) SELECT count(*) FILTER (WHERE p <> 'equals') AS triples, "
        "count(DISTINCT CASE WHEN p = 'type' THEN o END) AS types, "
        "count(DISTINCT CASE WHEN p NOT IN ('type', 'equals') THEN p END) AS properties, "
        "count(*) FILTER (WHERE p = 'equals') AS equality_axioms FROM t",
    )
_AXIOMS = "x AS (SELECT 1) SELECT DISTINCT s AS a, o AS b FROM t WHERE p = 'equals'"
add("axioms_part", lambda s, d: equality.axioms(load_kb(s, d, "part")), oracle.triples("part") + _AXIOMS)
add("axioms_document", lambda s, d: equality.axioms(load_kb(s, d, "corpus")), oracle.triples("corpus") + _AXIOMS)

_CLIQUES = oracle._CLOSURE + "x AS (SELECT 1) SELECT m AS member, r AS rep FROM rp"
for _name, _method in (("local", "local"), ("minlabel", "min_label"), ("star", "star"), ("recursive", "recursive")):
    add(
        f"cliques_{_name}_part",
        lambda s, d, m=_method: equality.cliques(equality.axioms(load_kb(s, d, "part")), m),
        oracle.triples("part") + _CLIQUES,
    )
add(
    "cliques_document",
    lambda s, d: equality.cliques(equality.axioms(load_kb(s, d, "corpus"))),
    oracle.triples("corpus") + _CLIQUES,
)
_SYNTH = {
    "chain": ("k + 1", "k % 5 < 4"),
    "star": ("(k // 5) * 5", "k % 5 > 0"),
    "cycle": ("(k // 5) * 5 + (k % 5 + 1) % 5", "TRUE"),
}
for _shape, (_other, _keep) in _SYNTH.items():
    add(
        f"cliques_{_shape}_customer",
        lambda s, d, x=_shape: equality.cliques(
            equality.synth_axioms(read_table(s, d, "customer"), "c_custkey", "customer/", x), "min_label" if x == "chain" else "star"
        ),
        f"""WITH RECURSIVE k AS (SELECT c_custkey AS k FROM customer),
ed0 AS (SELECT concat('customer/', k) AS a, concat('customer/', {_other}) AS b FROM k
        WHERE {_keep} AND CAST('0x' || substr(md5(concat('0:', k // 5)), 1, 2) AS INT) % 3 = 0),
ed AS (SELECT a, b FROM ed0 UNION SELECT b, a FROM ed0),
cl(m, n) AS (SELECT a, a FROM ed UNION SELECT cl.m, ed.b FROM cl JOIN ed ON cl.n = ed.a)
SELECT m AS member, min(n) AS rep FROM cl GROUP BY m""",
    )
add(
    "clique_stats_part",
    lambda s, d: equality.clique_stats(
        (k := load_kb(s, d, "part")), equality.cliques(equality.axioms(k)), "Part"
    ),
    oracle.triples("part")
    + oracle._CLOSURE
    + "z AS (SELECT r, count(*) AS n FROM rp GROUP BY r) SELECT count(*) AS cliques, CAST(sum(n) AS BIGINT) AS members, max(n) AS largest FROM z",
)

# --- normalising -------------------------------------------------------------------------------

_SPO = "x AS (SELECT 1) SELECT s, p, o FROM g"
add("normalise_part", lambda s, d: normalise(load_kb(s, d, "part")).triples.select("s", "p", "o"), oracle.base("part") + _SPO)
add(
    "normalise_subject_part",
    lambda s, d: normalise(load_kb(s, d, "part"), sides=("s",)).triples.select("s", "p", "o"),
    oracle.base("part", sides="s") + _SPO,
)
add(
    "normalise_object_order",
    lambda s, d: normalise(load_kb(s, d, "order_parts"), sides=("o",)).triples.select("s", "p", "o"),
    oracle.base("order_parts", sides="o") + _SPO,
)
for _kb, _type in (("part", "Part"), ("corpus", "Document")):
    add(
        f"rewrite_stats_{'document' if _kb == 'corpus' else _kb}",
        lambda s, d, k=_kb, t=_type: rewrite_stats((b := load_kb(s, d, k)), normalise(b), t),
        oracle.base(_kb)
        + f"x AS (SELECT 1) SELECT '{_type}' AS type, (SELECT count(*) FROM t WHERE p <> 'equals' AND s IN "
        f"(SELECT s FROM t WHERE p = 'type' AND o = '{_type}')) AS before, "
        f"(SELECT count(*) FROM g WHERE s IN (SELECT s FROM ty WHERE type = '{_type}')) AS after",
    )
add(
    "except_rewrite_part",
    lambda s, d: diff((b := load_kb(s, d, "part")), normalise(b)),
    oracle.base("part")
    + "a AS (SELECT s, p, o FROM t WHERE p <> 'equals'), n AS (SELECT s, p, o FROM g) "
    "SELECT *, 'removed' AS change FROM (SELECT * FROM a EXCEPT SELECT * FROM n) UNION ALL "
    "SELECT *, 'added' AS change FROM (SELECT * FROM n EXCEPT SELECT * FROM a)",
)

# --- counts, histogram, summary --------------------------------------------------------------------


def _counts(kb: str, type_: str, **options) -> Query:
    def run(spark, sf_dir):
        g, groups = B.prepared(load_kb(spark, sf_dir, kb))
        return cardinality.count_values(g, type_, **options)

    return run


_COUNTED = {
    "part": "Part", "order": "Order", "nation": "Nation", "document": "Document", "host": "Host", "user": "User",
    "conversation": "Conversation", "customer": "Customer",
}
KB_OF = {
    "part": "part", "order": "order", "nation": "nation", "document": "corpus", "host": "web", "user": "activity",
    "conversation": "dialogue", "customer": "customer", "page": "web",
}
for _name, _type in _COUNTED.items():
    add(f"counts_{_name}", _counts(KB_OF[_name], _type), oracle.counts(KB_OF[_name], _type))
for _name in ("document", "conversation", "customer"):
    add(
        f"counts_zero_{_name}",
        _counts(KB_OF[_name], _COUNTED[_name], zero_fill=True),
        oracle.counts(KB_OF[_name], _COUNTED[_name], zero=True),
    )
add(
    "counts_user_key",
    lambda s, d: _counts("activity", "User")(s, d).where("p = 'key'"),
    oracle.counts("activity", "User") + " WHERE p = 'key'",
)
add(
    "counts_vector_component",
    lambda s, d: _counts("vectors", "Vector")(s, d),
    oracle.counts("vectors", "Vector"),
)
add(
    "counts_document_words",
    lambda s, d: _counts("corpus_text", "Document")(s, d),
    oracle.counts("corpus_text", "Document"),
)
add(
    "histogram_order",
    lambda s, d: cardinality.histogram(_counts("order", "Order")(s, d)),
    oracle.counted("order", "Order") + "x AS (SELECT 1) SELECT type, p, v, count(*) AS freq FROM c GROUP BY type, p, v",
)
add(
    "summary_order",
    lambda s, d: outliers.summarise(cardinality.histogram(_counts("order", "Order")(s, d))).select(
        "type", "p", "n", "zeros", *[F.round(c, 6).alias(c) for c in ("mean", "sd", "median", "mad", "q1", "q3", "lo", "hi")]
    ),
    oracle.counted("order", "Order")
    + oracle.interval("boxplot").rstrip().rstrip(",")
    + "\nSELECT type, p, n, zeros, round(mean, 6) AS mean, round(sd, 6) AS sd, round(med, 6) AS median, round(mad, 6) AS mad, "
    "round(q1, 6) AS q1, round(q3, 6) AS q3, round(lo, 6) AS lo, round(hi, 6) AS hi FROM iv",
)

# --- outlier rules --------------------------------------------------------------------------------

_RULES = {"box": "boxplot", "esd": "esd", "hampel": "hampel", "none": "none"}
for _short, _rule in _RULES.items():
    for _name in ("order", "customer", "host"):
        add(
            f"outlier_{_short}_{_name}",
            lambda s, d, r=_rule, n=_name: flat(B.mine(load_kb(s, d, KB_OF[n]), _COUNTED[n], outliers=outliers.RULES[r])),
            oracle.mine(KB_OF[_name], _COUNTED[_name], _rule),
        )
    add(
        f"outlier_{_short}_systemturn",
        lambda s, d, r=_rule: flat(
            B.mine(load_kb(s, d, "dialogue"), "Conversation", zero_fill=True, outliers=outliers.RULES[r])
        ).where("p = 'systemTurn'"),
        oracle.mine("dialogue", "Conversation", _rule, "WHERE p = 'systemTurn'", zero=True),
    )
add(
    "compare_rules_order",
    lambda s, d: flat(
        B.compare_rules(
            cardinality.histogram(_counts("order", "Order")(s, d)), [outliers.RULES[r] for r in ("boxplot", "esd", "hampel")]
        )
    ).select("type", "p", "rule", "lower", "upper", (F.col("outliers_below") + F.col("outliers_above")).alias("dropped")),
    "\nUNION ALL\n".join(
        f"SELECT type, p, rule, lower, upper, outliers_below + outliers_above AS dropped FROM ({oracle.mine('order', 'Order', r)})"
        for r in ("boxplot", "esd", "hampel")
    ),
)
add(
    "cube_rules_order",
    lambda s, d: flat(
        B.compare_rules(
            cardinality.histogram(_counts("order", "Order")(s, d)), [outliers.RULES[r] for r in ("boxplot", "esd", "hampel")]
        )
    )
    .cube("p", "rule")
    .agg(F.sum(F.col("outliers_below") + F.col("outliers_above")).alias("dropped"), F.max("upper").alias("upper")),
    "SELECT p, rule, CAST(sum(outliers_below + outliers_above) AS BIGINT) AS dropped, max(upper) AS upper FROM ("
    + " UNION ALL ".join(f"SELECT * FROM ({oracle.mine('order', 'Order', r)})" for r in ("boxplot", "esd", "hampel"))
    + ") GROUP BY CUBE (p, rule)",
)
add(
    "mine_salted_nation",
    lambda s, d: flat(B.mine(load_kb(s, d, "nation"), "Nation", hub_salts=8)),
    oracle.mine("nation", "Nation"),
)
add(
    "outlier_sketch_order",
    lambda s, d: flat(B.mine(load_kb(s, d, "order"), "Order", outliers=outliers.Boxplot(approx=10_000))),
    oracle.mine("order", "Order").replace("quantile_cont", "quantile_disc"),
)
add(
    "outlier_sketch_zeros_document",
    lambda s, d: flat(B.mine(load_kb(s, d, "corpus"), "Document", zero_fill=True, outliers=outliers.Boxplot(approx=10_000))),
    oracle.mine("corpus", "Document", zero=True).replace("quantile_cont", "quantile_disc"),
)


def _outlier_entities(kb: str, type_: str, k: int = 50) -> Query:
    def run(spark, sf_dir):
        counts, histo = B.mined_histogram(load_kb(spark, sf_dir, kb), type_)
        return outliers.outlier_entities(counts, outliers.summarise(histo), k)

    return run


for _name in ("nation", "host"):
    add(
        f"outlier_entities_{_name}",
        _outlier_entities(KB_OF[_name], _COUNTED[_name]),
        oracle.counted(KB_OF[_name], _COUNTED[_name])
        + oracle.interval("boxplot").rstrip().rstrip(",")
        + "\nSELECT c.type, c.p, c.entity, c.v FROM c JOIN iv ON c.type = iv.type AND c.p = iv.p "
        "WHERE c.v < lo OR c.v > hi ORDER BY c.v DESC, c.type, c.p, c.entity LIMIT 50",
    )

# --- mining ---------------------------------------------------------------------------------------

_MINED = {**_COUNTED, "page": "Page"}
for _name in ("part", "order", "customer", "nation", "document", "page", "user", "conversation"):
    add(
        f"mine_{_name}",
        lambda s, d, n=_name: flat(B.mine(load_kb(s, d, KB_OF[n]), _MINED[n])),
        oracle.mine(KB_OF[_name], _MINED[_name]),
    )
add("mine_all", lambda s, d: flat(B.mine(load_kb(s, d, "all"))), oracle.mine("all"))
add(
    "mine_zero_document",
    lambda s, d: flat(B.mine(load_kb(s, d, "corpus"), "Document", zero_fill=True)),
    oracle.mine("corpus", "Document", zero=True),
)
add(
    "unqualified_commerce",
    lambda s, d: flat(B.mine(load_kb(s, d, "trade"), None)),
    oracle.mine("trade", unqualified=True),
)
add(
    "open_upper_nation",
    lambda s, d: flat(B.mine(load_kb(s, d, "nation"), "Nation", open_upper="if_outliers_above")),
    oracle.mine("nation", "Nation", open_upper="count(*) FILTER (WHERE c.v > hi) > 0"),
)

_SET = ("brand", "name")
for _mode in ("each", "total", "present"):
    if _mode == "each":
        _sql = (
            oracle.counted("part", "Part")
            + oracle.bounds_cte()
            + f"SELECT type, 'brand,name' AS properties, min(lower) AS lower, max(upper) AS upper, min(support) AS support FROM b WHERE p IN ({_in(_SET)}) GROUP BY type"
        )
    else:
        _value = "CAST(sum(v) AS BIGINT)" if _mode == "total" else "count(DISTINCT p)"
        _sql = (
            oracle.counted("part", "Part").replace("c AS (SELECT * FROM c0)", f"c AS (SELECT type, 'set' AS p, entity, {_value} AS v FROM c0 WHERE p IN ({_in(_SET)}) GROUP BY type, entity)")
            + oracle.bounds_cte()
            + "SELECT type, 'brand,name' AS properties, lower, upper, support FROM b"
        )
    add(
        f"set_{_mode}_part",
        lambda s, d, m=_mode: B.mine_set(load_kb(s, d, "part"), _SET, "Part", m).withColumn(
            "properties", F.array_join("properties", ",")
        ),
        _sql,
    )

# --- the single-statement variant -------------------------------------------------------------------

add(
    "nested_part_suppliedby",
    lambda s, d: nested.nested_query(load_kb(s, d, "part"), "suppliedBy", "Part"),
    oracle.counted("part", "Part") + "x AS (SELECT 1) SELECT entity, v FROM c WHERE p = 'suppliedBy'",
)
add(
    "nested_order_haspart",
    lambda s, d: nested.nested_query(load_kb(s, d, "order_parts"), "hasPart", "Order"),
    oracle.counted("order_parts", "Order") + "x AS (SELECT 1) SELECT entity, v FROM c WHERE p = 'hasPart'",
)
add(
    "nested_bounds_part",
    lambda s, d: flat(nested.mine_nested_bounds(load_kb(s, d, "part"), "Part")),
    oracle.mine("part", "Part"),
)
add("mine_nested_part", lambda s, d: nested.mine_nested(load_kb(s, d, "part"), "Part"), oracle.counts("part", "Part"))
add(
    "nested_closure_part",
    lambda s, d: nested.mine_nested(
        (k := load_kb(s, d, "part")), "Part", None, equality.cliques(equality.axioms(k))
    ),
    oracle.counts("part", "Part"),
)

# --- validation and quality --------------------------------------------------------------------------


def _assessed(kb: str, type_: str, props=None, mode: str = "open") -> Query:
    def run(spark, sf_dir):
        return quality.checks(*workloads.constrained(load_kb(spark, sf_dir, kb), type_, props), mode)

    return run


add(
    "below_min_document",
    lambda s, d: validate.violations(normalise(load_kb(s, d, "corpus")), "quality", "Document", 1, "min"),
    oracle.base("corpus")
    + "x AS (SELECT 1) SELECT type, 'quality' AS p, s AS entity, CAST(0 AS BIGINT) AS v, 'min' AS side FROM ty WHERE type = 'Document' "
    "AND s NOT IN (SELECT s FROM g WHERE p = 'quality')",
)
add(
    "above_max_part",
    lambda s, d: validate.violations(normalise(load_kb(s, d, "part")), "size", "Part", 1, "max"),
    oracle.counted("part", "Part") + "x AS (SELECT 1) SELECT type, p, entity, v, 'max' AS side FROM c WHERE p = 'size' AND v > 1",
)
add(
    "validate_all_part",
    lambda s, d: validate.validate_all(*workloads.constrained(load_kb(s, d, "part"), "Part")),
    oracle.quality_cte("part", "Part") + oracle.VIOLATIONS,
)
add(
    "bl_validate_each_part",
    lambda s, d: (lambda g, c, k: validate.validate_each(g, k))(*workloads.constrained(load_kb(s, d, "part"), "Part")),
    oracle.quality_cte("part", "Part") + oracle.VIOLATIONS,
)
for _name, (_kb, _type, _props) in workloads.QUALITY.items():
    add(f"quality_{_name}", _assessed(_kb, _type, _props), oracle.quality_cte(_kb, _type, _props) + oracle.CHECKS_OPEN)
add("quality_ratios_all", workloads.w4, workloads.w4_sql())
add(
    "quality_strict_part",
    _assessed("part", "Part", None, "strict"),
    oracle.quality_cte("part", "Part") + oracle.CHECKS_STRICT,
)
add(
    "quality_shares_document",
    lambda s, d: quality.shares(_assessed("corpus", "Document")(s, d)).select(
        "type", "p", *[F.round(c, 6).alias(c) for c in ("missing", "below", "above")]
    ),
    oracle.quality_cte("corpus", "Document")
    + "SELECT type, p, round(avg(CAST(v = 0 AS INT)), 6) AS missing, round(avg(CAST(v < lower AS INT)), 6) AS below, "
    "round(avg(CAST(v > upper AS INT)), 6) AS above FROM w GROUP BY type, p",
)
add(
    "promote_document",
    lambda s, d: flat(
        quality.promote(
            B.mine(load_kb(s, d, "corpus"), "Document", zero_fill=True),
            s.createDataFrame(
                [("Document", "quality", True, 1, None), ("Document", "length", False, None, None)],
                "type string, p string, accept boolean, lower long, upper long",
            ),
        )
    ).select("type", "p", "lower", "upper", "status"),
    oracle.counted("corpus", "Document", zero=True)
    + oracle.bounds_cte()
    + "SELECT type, p, CASE WHEN p = 'quality' THEN 1 ELSE lower END AS lower, upper, CASE WHEN p = 'quality' THEN 'constraint' "
    "WHEN p = 'length' THEN 'rejected' ELSE status END AS status FROM b",
)

# --- baselines and ablations -------------------------------------------------------------------------

add("bl_una_count_part", lambda s, d: cardinality.count_plain(load_kb(s, d, "part"), "Part"), oracle.counts("part", "Part", una=True))
add(
    "bl_una_bounds_part",
    lambda s, d: flat(B.mine(load_kb(s, d, "part"), "Part", assumption="una", outliers=outliers.NoFilter())),
    oracle.mine("part", "Part", "none", una=True),
)
add(
    "bl_una_filtered_part",
    lambda s, d: flat(B.mine(load_kb(s, d, "part"), "Part", assumption="una")),
    oracle.mine("part", "Part", una=True),
)


def _in_place(spark: SparkSession, sf_dir: str) -> DataFrame:
    import uuid

    path = f"{checkpoint_dir(spark).rstrip('/')}/in-place-{uuid.uuid4().hex}"
    return normalise(load_kb(spark, sf_dir, "part"), materialise=path).triples.select("s", "p", "o")


add("bl_inplace_part", _in_place, oracle.base("part") + _SPO)
add(
    "bound_diff_una_part",
    lambda s, d: B.bound_diff(
        B.mine((k := load_kb(s, d, "part")), "Part", assumption="una"), B.mine(k, "Part")
    ).withColumn("properties", F.array_join("properties", ",")),
    f"SELECT coalesce(x.type, y.type) AS type, coalesce(x.p, y.p) AS properties, x.lower AS lower_a, x.upper AS upper_a, "
    f"y.lower AS lower_b, y.upper AS upper_b FROM ({oracle.mine('part', 'Part', una=True)}) x FULL JOIN ({oracle.mine('part', 'Part')}) y "
    "ON x.type = y.type AND x.p = y.p WHERE x.lower IS DISTINCT FROM y.lower OR x.upper IS DISTINCT FROM y.upper",
)
add(
    "ab_cascade_part",
    lambda s, d: equality.cliques(equality.axioms(load_kb(s, d, "part")), "cascade_literal"),
)
add(
    "ab_domain_part",
    lambda s, d: flat(B.mine(load_kb(s, d, "trade"), "Nation", domain="all_subjects")),
    oracle.base("trade")
    + "u AS (SELECT DISTINCT ty.type, g.p FROM g JOIN ty ON ty.s = g.s WHERE ty.type = 'Nation' AND g.p <> 'type'),\n"
    "c AS (SELECT u.type, g.p, g.s AS entity, count(*) AS v FROM g JOIN u ON u.p = g.p GROUP BY u.type, g.p, g.s),\n"
    + oracle.bounds_cte()
    + "SELECT * FROM b",
)
add(
    "ab_typing_part",
    lambda s, d: flat(B.mine(load_kb(s, d, "part"), "Part", typing="member")),
    oracle.mine("part", "Part"),
)

# --- reports over counts and bounds -----------------------------------------------------------------

_PLACED = "p = 'placed'"
add(
    "ntile_order",
    lambda s, d: _counts("customer", "Customer")(s, d)
    .where(_PLACED)
    .select(
        "entity",
        "v",
        F.ntile(4).over(W.partitionBy("type", "p").orderBy("v", "entity")).cast("long").alias("quarter"),
        F.round(F.percent_rank().over(W.partitionBy("type", "p").orderBy("v")), 6).alias("percent_rank"),
        F.round(F.cume_dist().over(W.partitionBy("type", "p").orderBy("v")), 6).alias("cume_dist"),
    ),
    oracle.counted("customer", "Customer")
    + "x AS (SELECT 1) SELECT entity, v, ntile(4) OVER (PARTITION BY type, p ORDER BY v, entity) AS quarter, "
    "round(percent_rank() OVER (PARTITION BY type, p ORDER BY v), 6) AS percent_rank, "
    "round(cume_dist() OVER (PARTITION BY type, p ORDER BY v), 6) AS cume_dist FROM c WHERE p = 'placed'",
)
add(
    "rank_customer_placed",
    lambda s, d: _counts("customer", "Customer")(s, d)
    .where(_PLACED)
    .select(
        "entity",
        "v",
        *[
            f().over(W.partitionBy("type", "p").orderBy(F.desc("v"), *tie)).cast("long").alias(n)
            for n, f, tie in (("rank", F.rank, ()), ("dense_rank", F.dense_rank, ()), ("row_number", F.row_number, ("entity",)))
        ],
    ),
    oracle.counted("customer", "Customer")
    + "x AS (SELECT 1) SELECT entity, v, rank() OVER (ORDER BY v DESC) AS rank, dense_rank() OVER (ORDER BY v DESC) AS dense_rank, "
    "row_number() OVER (ORDER BY v DESC, entity) AS row_number FROM c WHERE p = 'placed'",
)
add(
    "cumulative_quantile_order",
    lambda s, d: workloads.cumulative_quantiles(cardinality.histogram(_counts("order", "Order")(s, d))),
    oracle.counted("order", "Order")
    + "x AS (SELECT 1) SELECT type, p, quantile_disc(v, 0.25) AS q1, quantile_disc(v, 0.5) AS median, quantile_disc(v, 0.75) AS q3 "
    "FROM c GROUP BY type, p",
)
add(
    "rollup_bounds",
    lambda s, d: quality.grouping_report(validate.validate_all(*workloads.constrained(load_kb(s, d, "part"), "Part"))),
    oracle.quality_cte("part", "Part")
    + ", v AS ("
    + oracle.VIOLATIONS
    + ") SELECT type, p, CAST(grouping(type, p) AS BIGINT) AS level, count(*) AS n FROM v GROUP BY GROUPING SETS ((type, p), (type), ())",
)
add(
    "pivot_bounds",
    lambda s, d: flat(B.mine(load_kb(s, d, "nation"), "Nation"))
    .groupBy("type")
    .pivot("p", ["name", "inRegion", "hasCustomer", "hasSupplier", "segment"])
    .agg(F.max("upper")),
    oracle.counted("nation", "Nation")
    + oracle.bounds_cte()
    + "SELECT type, "
    + ", ".join(f"max(upper) FILTER (WHERE p = '{p}') AS \"{p}\"" for p in ("name", "inRegion", "hasCustomer", "hasSupplier", "segment"))
    + " FROM b GROUP BY type",
)
add(
    "intersect_predicates",
    lambda s, d: load_kb(s, d, "trade").shared_predicates("Nation", "Customer"),
    oracle.base("trade", una=True)
    + "u AS (SELECT DISTINCT ty.type, g.p FROM g JOIN ty ON ty.s = g.s WHERE g.p <> 'type') "
    "SELECT p FROM u WHERE type = 'Nation' INTERSECT SELECT p FROM u WHERE type = 'Customer'",
)
add(
    "bounds_text_document",
    lambda s, d: B.mine(load_kb(s, d, "corpus"), "Document", zero_fill=True).select(B.format_bound().alias("text")),
    oracle.counted("corpus", "Document", zero=True)
    + oracle.bounds_cte()
    + "SELECT 'card({' || p || '},' || type || ')=(' || lower || ',' || coalesce(CAST(upper AS VARCHAR), '∞') || ')' AS text FROM b",
)
add(
    "parse_bounds_document",
    lambda s, d: B.parse_bound(
        B.mine(load_kb(s, d, "corpus"), "Document", zero_fill=True).select(B.format_bound().alias("text"))
    ).withColumn("properties", F.array_join("properties", ",")),
    oracle.counted("corpus", "Document", zero=True)
    + oracle.bounds_cte()
    + "SELECT type, p AS properties, lower, upper FROM b",
)
add(
    "shapes_part",
    lambda s, d: shapes.to_shapes(B.mine(load_kb(s, d, "part"), "Part")),
    oracle.counted("part", "Part")
    + oracle.bounds_cte()
    + "SELECT type, p, 'kb:' || type || 'Shape a sh:NodeShape; sh:targetClass kb:' || type || '; sh:property [ sh:path kb:' || p || "
    "'; sh:minCount ' || lower || '; sh:maxCount ' || upper || ' ] .' AS shape FROM b",
)
add(
    "restrictions_part",
    lambda s, d: shapes.to_restrictions(B.mine(load_kb(s, d, "part"), "Part")),
    oracle.counted("part", "Part")
    + oracle.bounds_cte()
    + "SELECT type, p, kind, 'kb:' || type || ' rdfs:subClassOf [ a owl:Restriction; owl:onProperty kb:' || p || '; owl:' || kind || ' ' || n || ' ] .' AS axiom "
    "FROM (SELECT type, p, 'minCardinality' AS kind, lower AS n FROM b UNION ALL SELECT type, p, 'maxCardinality', upper FROM b) WHERE n IS NOT NULL",
)
add(
    "schema_graph_commerce",
    lambda s, d: shapes.schema_graph((g := B.prepared(load_kb(s, d, "trade"))[0]), B.mine(g)),
    oracle.counted("trade")
    + oracle.bounds_cte()
    + "SELECT DISTINCT b.type, b.p, y.type AS target, b.lower, b.upper FROM g JOIN ty x ON x.s = g.s JOIN ty y ON y.s = g.o "
    "JOIN b ON b.type = x.type AND b.p = g.p WHERE g.ok <> 'literal'",
)
add(
    "entity_profile_map_part",
    lambda s, d: load_kb(s, d, "part").describe("Part").select(F.col("s").alias("entity"), F.to_json("profile").alias("profile")),
    oracle.counted("part", "Part", una=True)
    + "x AS (SELECT 1) SELECT entity, '{' || string_agg('\"' || p || '\":' || v, ',' ORDER BY p) || '}' AS profile FROM c GROUP BY entity",
)

# --- patterns over triples -----------------------------------------------------------------------------

add(
    "match_part",
    lambda s, d: load_kb(s, d, "part").match(s="part/17", p="suppliedBy").select("s", "p", "o"),
    oracle.triples("part") + "x AS (SELECT 1) SELECT s, p, o FROM t WHERE s = 'part/17' AND p = 'suppliedBy'",
)
add(
    "bgp_nation_orders",
    lambda s, d: load_kb(s, d, "trade").bgp(
        [("?customer", "inNation", "nation/3"), ("?customer", "placed", "?order"), ("?order", "status", "?status")]
    ),
    oracle.triples("trade")
    + "x AS (SELECT 1) SELECT a.s AS customer, b.o AS \"order\", c.o AS status FROM t a JOIN t b ON b.s = a.s AND b.p = 'placed' "
    "JOIN t c ON c.s = b.o AND c.p = 'status' WHERE a.p = 'inNation' AND a.o = 'nation/3' AND a.s LIKE 'customer/%'",
)
add(
    "optional_order_line",
    lambda s, d: load_kb(s, d, "order").optional([("?order", "status", "F")], ("?order", "hasLine", "?line")),
    # Written by hand from the tables: lines are numbered within their order.
    "SELECT concat('order/', o_orderkey) AS \"order\", CASE WHEN n.k IS NOT NULL THEN concat('_:l', o_orderkey, '.', n.k) END AS line "
    "FROM orders LEFT JOIN (SELECT l_orderkey, unnest(range(1, count(*) + 1)) AS k FROM lineitem GROUP BY l_orderkey) n "
    "ON n.l_orderkey = o_orderkey WHERE o_orderstatus = 'F'",
)
for _kind, _not in (("without", "NOT "), ("having", "")):
    add(
        f"{_kind}_document_quality",
        lambda s, d, k=_kind: getattr(load_kb(s, d, "corpus"), k)("Document", "quality"),
        oracle.triples("corpus")
        + f"x AS (SELECT 1) SELECT DISTINCT s FROM t WHERE p = 'type' AND o = 'Document' AND s {_not}IN (SELECT s FROM t WHERE p = 'quality')",
    )
add(
    "types_all",
    lambda s, d: load_kb(s, d, "all").types(),
    oracle.triples("all") + "x AS (SELECT 1) SELECT o AS type, count(DISTINCT s) AS n FROM t WHERE p = 'type' GROUP BY o",
)
add(
    "instances_part",
    lambda s, d: cardinality.instances((k := load_kb(s, d, "part")), "Part")
    .withColumn("assumption", F.lit("una"))
    .unionByName(cardinality.instances(normalise(k), "Part").withColumn("assumption", F.lit("una2"))),
    oracle.base("part")
    + "x AS (SELECT 1) SELECT count(DISTINCT s) AS n, 'una' AS assumption FROM t WHERE p = 'type' UNION ALL "
    "SELECT count(DISTINCT s), 'una2' FROM g WHERE p = 'type'",
)
add(
    "top_suppliers",
    lambda s, d: load_kb(s, d, "part").top_values("suppliedBy", 20),
    oracle.triples("part") + "x AS (SELECT 1) SELECT o, count(*) AS n FROM t WHERE p = 'suppliedBy' GROUP BY o ORDER BY n DESC, o LIMIT 20",
)
add(
    "pick_properties_part",
    lambda s, d: load_kb(s, d, "part").pick_properties("Part", 5, 1),
    "SELECT p FROM (VALUES ('name'), ('brand'), ('category'), ('size'), ('price'), ('suppliedBy')) t(p) ORDER BY md5('1:' || p), p LIMIT 5",
)
add(
    "sample_entities_order",
    lambda s, d: flat(B.mine(load_kb(s, d, "order").sample_entities(100), "Order")),
    oracle.mine("order", "Order").replace(
        "g AS (SELECT DISTINCT", "g AS (SELECT * FROM (SELECT DISTINCT", 1
    ).replace(
        "WHERE p <> 'equals'),", "WHERE p <> 'equals') WHERE CAST('0x' || substr(md5('0:' || s), 1, 8) AS BIGINT) % 1000 < 100),", 1
    ),
)
add(
    "range_violations_user",
    lambda s, d: (lambda g, c, k: validate.bounds_lookup(c, k))(*workloads.constrained(load_kb(s, d, "activity"), "User")),
    oracle.counted("activity", "User")
    + oracle.bounds_cte()
    + "SELECT c.type, c.p, c.entity, c.v, b.lower, b.upper FROM c JOIN b ON c.type = b.type AND c.p = b.p AND (c.v < b.lower OR c.v > b.upper)",
)
add("asof_bounds_order", workloads.asof_bounds, workloads.ASOF_SQL)
add("bounds_by_year_order", workloads.bounds_by_year, workloads.YEAR_SQL)

# --- sketches, functions, streams, sources -------------------------------------------------------------

add("approx_counts_order", lambda s, d: cardinality.approx_counts(load_kb(s, d, "order"), "Order"))
for _short, _rule in (("box", "boxplot"), ("esd", "esd"), ("hampel", "hampel")):
    add(
        f"udaf_{_short}_customer",
        lambda s, d, r=_rule: _counts("customer", "Customer")(s, d)
        .groupBy("type", "p")
        .agg(aggregates.bounds_udaf(r)("v").alias("b"))
        .select("type", "p", F.get("b", 0).alias("lower"), F.get("b", 1).alias("upper")),
        oracle.counted("customer", "Customer")
        + oracle.bounds_cte(_rule)
        + "SELECT type, p, lower, upper FROM b",
    )
add(
    "sql_views_part",
    lambda s, d: aggregates.register_views(load_kb(s, d, "part"), "Part", "pb").sql(
        "SELECT type, p, count(*) AS entities, sum(v) AS n FROM pb_counts GROUP BY type, p"
    ),
    oracle.counted("part", "Part") + "x AS (SELECT 1) SELECT type, p, count(*) AS entities, CAST(sum(v) AS BIGINT) AS n FROM c GROUP BY type, p",
)
add(
    "ntriples_round_trip_nation",
    lambda s, d: ntriples.parse_lines(ntriples.to_lines(load_kb(s, d, "nation").triples.distinct()))[0].select("s", "p", "o", "o_kind"),
    oracle.triples("nation") + "x AS (SELECT 1) SELECT s, p, o, ok AS o_kind FROM t",
)
add(
    "encode_round_trip_nation",
    lambda s, d: decode(*encode(load_kb(s, d, "nation").triples.distinct())).select("s", "p", "o"),
    oracle.triples("nation") + "x AS (SELECT 1) SELECT s, p, o FROM t",
)
for _name in ("tumbling", "sliding", "session", "dedup"):
    add(f"stream_{_name}_user", getattr(streams, f"{_name}_user"), getattr(streams, f"{_name.upper()}_SQL"))
add("stream_bounds_user", streams.running_bounds_user, streams.BOUNDS_SQL)
add("stream_late_rows_user", streams.late_rows_user, streams.LATE_ROWS_SQL)
add("stream_late_axioms_user", streams.late_axioms_user, streams.LATE_SQL)
add("stream_alerts_user", streams.alerts_user, streams.ALERTS_SQL)

# --- experiment workloads --------------------------------------------------------------------------------

add("w1_profiles", workloads.w1, workloads.w1_sql())
add("w5_document_bounds", workloads.w5, workloads.w5_sql())
add("w6_real_outliers", workloads.w6, workloads.w6_sql())
add("w8_una_against_merged", workloads.w8, workloads.w8_sql())
add("w9_walk_through", workloads.w9, workloads.w9_sql())
add("w10_statements", workloads.w10, workloads.w10_sql())
add("w11_rule_order", workloads.w11, workloads.w11_sql())
add("w12_degenerate", workloads.w12, workloads.w12_sql())


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_ORACLES)
