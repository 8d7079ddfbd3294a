"""DuckDB SQL for the queries, written apart from the Spark operators.

Only the triples come from the shared mappings. Counting, closure, quartiles and checks are
plain SQL over rows: no histogram, no rounds.
"""

from __future__ import annotations

from propbounds.sources.kbs import SOURCES
from propbounds.sources.mapping import mapping_sql

_CLOSURE = """
ax AS (SELECT DISTINCT s AS a, o AS b FROM t WHERE p = 'equals' AND ok <> 'literal' AND s <> o),
ed AS (SELECT a, b FROM ax UNION SELECT b, a FROM ax),
cl(m, n) AS (SELECT a, a FROM ed UNION SELECT cl.m, ed.b FROM cl JOIN ed ON cl.n = ed.a),
rp AS (SELECT m, min(n) AS r FROM cl GROUP BY m),
"""
_TYPED = "ty AS (SELECT DISTINCT s, o AS type FROM g WHERE p = 'type'),\n"


def triples(kb: str) -> str:
    return f"WITH RECURSIVE t AS (\n{mapping_sql(SOURCES[kb].mappings)}\n),\n"


def base(kb: str, una: bool = False, sides: str = "so") -> str:
    """CTEs up to the set of triples ``g`` and the typed entities ``ty``."""
    if una:
        return triples(kb) + "g AS (SELECT * FROM t WHERE p <> 'equals'),\n" + _TYPED
    s = "coalesce(x.r, t.s)" if "s" in sides else "t.s"
    o = "CASE WHEN ok <> 'literal' THEN coalesce(y.r, t.o) ELSE t.o END" if "o" in sides else "t.o"
    return (
        triples(kb)
        + _CLOSURE
        + f"g AS (SELECT DISTINCT {s} AS s, p, {o} AS o, ok, dt FROM t LEFT JOIN rp x ON x.m = t.s "
        "LEFT JOIN rp y ON y.m = t.o AND t.ok <> 'literal' WHERE p <> 'equals'),\n" + _TYPED
    )


def counted(kb: str, type_: str | None = None, una: bool = False, zero: bool = False, unqualified: bool = False) -> str:
    """CTEs up to the counts ``c(type, p, entity, v)``."""
    if unqualified:
        return base(kb, una) + (
            "c AS (SELECT CAST(NULL AS VARCHAR) AS type, p, s AS entity, count(*) AS v FROM g WHERE p <> 'type' GROUP BY p, s),\n"
        )
    only = f" AND ty.type = '{type_}'" if type_ else ""
    out = base(kb, una) + (
        "c0 AS (SELECT ty.type, g.p, g.s AS entity, count(*) AS v FROM g JOIN ty ON ty.s = g.s "
        f"WHERE g.p <> 'type'{only} GROUP BY ty.type, g.p, g.s),\n"
    )
    if not zero:
        return out + "c AS (SELECT * FROM c0),\n"
    return out + (
        "c AS (SELECT * FROM c0 UNION ALL SELECT ty.type, u.p, ty.s, 0 FROM ty JOIN (SELECT DISTINCT type, p FROM c0) u "
        "ON u.type = ty.type LEFT JOIN c0 ON c0.type = ty.type AND c0.p = u.p AND c0.entity = ty.s WHERE c0.v IS NULL),\n"
    )


INTERVALS = {
    "none": ("CAST(NULL AS DOUBLE)", "CAST(NULL AS DOUBLE)"),
    "boxplot": ("q1 - 1.5 * (q3 - q1)", "q3 + 1.5 * (q3 - q1)"),
    "esd": ("mean - 3.0 * sd", "mean + 3.0 * sd"),
    "hampel": ("med - 3.0 * mad", "med + 3.0 * mad"),
}
STATS = """
st AS (SELECT type, p, count(*) AS n, count(*) FILTER (WHERE v = 0) AS zeros, avg(v) AS mean, stddev_pop(v) AS sd,
              median(v) AS med, quantile_cont(v, 0.25) AS q1, quantile_cont(v, 0.75) AS q3 FROM c GROUP BY type, p),
md AS (SELECT c.type, c.p, median(abs(c.v - st.med)) AS mad FROM c JOIN st
       ON c.type IS NOT DISTINCT FROM st.type AND c.p = st.p GROUP BY c.type, c.p),
"""


def interval(rule: str) -> str:
    lo, hi = INTERVALS[rule]
    return STATS + (
        f"iv AS (SELECT st.*, mad, {lo} AS lo, {hi} AS hi FROM st JOIN md ON st.type IS NOT DISTINCT FROM md.type AND st.p = md.p),\n"
    )


def bounds_cte(rule: str = "boxplot", open_upper: str = "FALSE") -> str:
    """CTEs from ``c`` to ``b``, the bounds."""
    return interval(rule) + f"""b AS (
  SELECT c.type, c.p,
         min(c.v) FILTER (WHERE c.v >= coalesce(lo, c.v) AND c.v <= coalesce(hi, c.v)) AS lower,
         CASE WHEN {open_upper} THEN NULL ELSE
              max(c.v) FILTER (WHERE c.v >= coalesce(lo, c.v) AND c.v <= coalesce(hi, c.v)) END AS upper,
         CASE WHEN count(*) FILTER (WHERE c.v >= coalesce(lo, c.v) AND c.v <= coalesce(hi, c.v)) = 0
              THEN 'empty' ELSE 'pattern' END AS status,
         '{rule}' AS rule, count(*) AS support,
         count(*) FILTER (WHERE c.v >= coalesce(lo, c.v) AND c.v <= coalesce(hi, c.v)) AS inliers,
         count(*) FILTER (WHERE c.v < lo) AS outliers_below, count(*) FILTER (WHERE c.v > hi) AS outliers_above,
         round(any_value(lo), 6) AS lo, round(any_value(hi), 6) AS hi
  FROM c JOIN iv ON c.type IS NOT DISTINCT FROM iv.type AND c.p = iv.p GROUP BY c.type, c.p)
"""


def counts(kb: str, type_: str | None = None, **options) -> str:
    return counted(kb, type_, **options).rstrip().rstrip(",") + "\nSELECT type, p, entity, v FROM c"


def mine(kb: str, type_: str | None = None, rule: str = "boxplot", where: str = "", open_upper: str = "FALSE", **options) -> str:
    return counted(kb, type_, **options) + bounds_cte(rule, open_upper) + f"SELECT * FROM b {where}"


def quality_cte(kb: str, type_: str, props: tuple[str, ...] | None = None) -> str:
    """CTEs to ``w``: a zero-filled count with its mined bound for every entity and property."""
    only = f" WHERE p IN ({', '.join(repr(p) for p in props)})" if props else ""
    return (
        counted(kb, type_)
        + bounds_cte()
        + f""", w AS (
  SELECT k.type, k.p, ty.s AS entity, coalesce(c.v, 0) AS v, k.lower, k.upper
  FROM (SELECT * FROM b{only}) k JOIN ty ON ty.type = k.type
  LEFT JOIN c ON c.type = k.type AND c.p = k.p AND c.entity = ty.s)
"""
    )


CHECKS_OPEN = """
SELECT type, p, count(*) AS entities, count(*) FILTER (WHERE v = 0) AS missing, count(*) FILTER (WHERE v < lower) AS below,
       count(*) FILTER (WHERE v > upper) AS above, bool_and(v >= lower) AS complete, bool_and(v <= upper) AS consistent
FROM w GROUP BY type, p
"""
CHECKS_STRICT = """
SELECT type, p, count(*) AS entities, count(*) FILTER (WHERE v = 0) AS missing, count(*) FILTER (WHERE v < lower) AS below,
       count(*) FILTER (WHERE v > upper) AS above, bool_and(v >= lower AND v <= upper) AS complete,
       bool_and(v = 0 OR (v >= lower AND v <= upper)) AS consistent
FROM w GROUP BY type, p
"""
VIOLATIONS = """
SELECT type, p, entity, v, CASE WHEN v < lower THEN 'min' ELSE 'max' END AS side FROM w WHERE v < lower OR v > upper
"""
