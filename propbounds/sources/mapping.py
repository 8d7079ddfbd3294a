"""Declarative mappings from tables to triples, for Spark and as SQL text for the oracle.

A mapping names where rows come from, how a subject is minted and which properties its
columns give. All properties of a row come out of one scan: the row becomes an array of
(predicate, object) structs that is inlined, and null objects mint no triple.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from propbounds.sources.catalog import Tables

TRIPLES = "s STRING, p STRING, o STRING, s_kind STRING, o_kind STRING, o_datatype STRING, o_lang STRING"
COLUMNS = ["s", "p", "o", "s_kind", "o_kind", "o_datatype", "o_lang"]
TYPE, EQUALS = "type", "equals"


@dataclass(frozen=True)
class Prop:
    """A property: its object as SQL of both dialects, and the kind of term.

    With ``many`` the object is an array, one triple for each element.
    """

    name: str
    spark: str
    kind: str = "literal"
    datatype: str | None = "string"
    duck: str | None = None
    many: bool = False

    @property
    def duck_sql(self) -> str:
        return self.duck or self.spark


@dataclass(frozen=True)
class Mapping:
    rows: str
    subject: str
    type: str | None = None
    props: tuple[Prop, ...] = ()
    s_kind: str = "iri"
    duck_rows: str | None = None


def link(name: str, sql: str, duck: str | None = None, kind: str = "iri", many: bool = False) -> Prop:
    return Prop(name, sql, kind, None, duck, many)


def literal(name: str, sql: str, datatype: str = "string", duck: str | None = None, many: bool = False) -> Prop:
    return Prop(name, sql, "literal", datatype, duck, many)


def _quoted(text: str | None) -> str:
    return "CAST(NULL AS STRING)" if text is None else f"'{text}'"


def triplify(tables: Tables, mapping: Mapping) -> DataFrame:
    """Triples of one mapping; narrow, one scan for all its properties, single-valued or not."""

    def term(name: str, value: str, kind: str, datatype: str | None) -> str:
        return f"named_struct('p', '{name}', 'o', concat('', {value}), 'o_kind', '{kind}', 'o_datatype', {_quoted(datatype)})"

    single = [term(p.name, p.spark, p.kind, p.datatype) for p in mapping.props if not p.many]
    if mapping.type:
        single.append(term(TYPE, f"'{mapping.type}'", "iri", None))
    arrays = [f"array({', '.join(single)})"] if single else []
    arrays += [f"coalesce(transform({p.spark}, _x -> {term(p.name, '_x', p.kind, p.datatype)}), array())" for p in mapping.props if p.many]
    every = arrays[0] if len(arrays) == 1 else f"concat({', '.join(arrays)})"
    source = mapping.rows if mapping.rows.lstrip().startswith("(") else "{" + mapping.rows + "}"
    return (
        tables.sql(f"SELECT {mapping.subject} AS s, inline({every}) FROM {source} AS r")
        .where("s IS NOT NULL AND o IS NOT NULL")
        .withColumn("s_kind", F.lit(mapping.s_kind))
        .withColumn("o_lang", F.lit(None).cast("string"))
        .select(*COLUMNS)
    )


def triplify_all(tables: Tables, mappings: tuple[Mapping, ...]) -> DataFrame:
    out = None
    for m in mappings:
        one = triplify(tables, m)
        out = one if out is None else out.unionAll(one)
    return out


def mapping_sql(mappings: tuple[Mapping, ...]) -> str:
    """DuckDB SQL of the same triples: ``s, p, o, ok, dt``, distinct."""
    selects = []
    for m in mappings:
        rows = (m.duck_rows or m.rows).replace("{", "").replace("}", "")
        if m.type:
            selects.append(f"SELECT {m.subject} AS s, '{TYPE}' AS p, '{m.type}' AS o, 'iri' AS ok, NULL AS dt FROM {rows} r")
        for p in m.props:
            dt = "NULL" if p.datatype is None else f"'{p.datatype}'"
            if p.many:
                selects.append(
                    f"SELECT s, p, concat('', x) AS o, ok, dt FROM (SELECT {m.subject} AS s, '{p.name}' AS p, "
                    f"unnest({p.duck_sql}) AS x, '{p.kind}' AS ok, {dt} AS dt FROM {rows} r) WHERE x IS NOT NULL"
                )
            else:
                selects.append(
                    f"SELECT {m.subject} AS s, '{p.name}' AS p, concat('', {p.duck_sql}) AS o, '{p.kind}' AS ok, {dt} AS dt "
                    f"FROM {rows} r WHERE ({p.duck_sql}) IS NOT NULL"
                )
    return "\nUNION\n".join(selects)


@dataclass(frozen=True)
class KBSource:
    """A named set of mappings."""

    name: str
    mappings: tuple[Mapping, ...] = field(default_factory=tuple)
