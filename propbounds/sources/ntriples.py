"""The line format for triples: reader, writer and a Python data source.

Lines follow the public N-Triples syntax. Our short IRIs are written as ``<urn:kb:...>`` and
read back without that prefix. Lines that do not parse go to a reject table.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from propbounds.sources.mapping import COLUMNS

BASE = "urn:kb:"
_LINE = (
    r'^\s*(<[^>]*>|_:\S+)\s+<([^>]*)>\s+(<[^>]*>|_:[^\s]+|"(?:[^"\\]|\\.)*"(?:\^\^<[^>]*>|@[A-Za-z0-9-]+)?)\s*\.\s*(?:#.*)?$'
)
_TERM = r'^"((?:[^"\\]|\\.)*)"(?:\^\^<([^>]*)>|@([A-Za-z0-9-]+))?$'
#: Escapes of the format, in the order in which they are applied on writing (fixed values).
_ESCAPES = (("\\", "\\\\"), ('"', '\\"'), ("\n", "\\n"), ("\r", "\\r"), ("\t", "\\t"))


def _escaped(c: Column) -> Column:
    for raw, written in _ESCAPES:
        c = F.replace(c, F.lit(raw), F.lit(written))
    return c


#: The single-letter escapes that a reader has to know (fixed values), and what an escape looks like.
_SINGLE = {"t": "\t", "b": "\b", "n": "\n", "r": "\r", "f": "\f", '"': '"', "'": "'", "\\": "\\"}
_PIECE = r"\\u[0-9A-Fa-f]{4}|\\U[0-9A-Fa-f]{8}|\\.|[^\\]+"


def _unescaped(c: Column) -> Column:
    """Text with its escapes decoded one by one, from left to right; unknown ones stay as they are."""

    def decoded(piece: Column) -> Column:
        code = F.decode(F.unhex(F.lpad(F.substr(piece, F.lit(3)), 8, "0")), "UTF-32")
        out = F.when(piece.rlike(r"^\\[uU][0-9A-Fa-f]{4}"), code)
        for letter, raw in _SINGLE.items():
            out = out.when(piece == F.lit("\\" + letter), F.lit(raw))
        return out.otherwise(piece)

    pieces = F.regexp_extract_all(c, F.lit(f"(?s)({_PIECE})"), F.lit(1))
    return F.when(c.contains("\\"), F.array_join(F.transform(pieces, decoded), "")).otherwise(c)


def _unescape_one(text: str) -> str:
    def decoded(m: re.Match) -> str:
        piece = m.group()
        if piece[:2] in ("\\u", "\\U") and len(piece) > 2:
            return chr(int(piece[2:], 16))
        return _SINGLE.get(piece[1:], piece) if piece[0] == "\\" else piece

    return re.sub(_PIECE, decoded, text, flags=re.S)


def _named(c: Column, kind: Column) -> Column:
    return F.when(kind == "bnode", c).otherwise(F.concat(F.lit(f"<{BASE}"), c, F.lit(">")))


def to_lines(triples: DataFrame) -> DataFrame:
    """``(value)``: one line a triple."""
    tail = F.when(F.col("o_lang").isNotNull(), F.concat(F.lit("@"), F.col("o_lang"))).when(
        F.col("o_datatype").isNotNull(), F.concat(F.lit(f"^^<{BASE}"), F.col("o_datatype"), F.lit(">"))
    ).otherwise("")
    o = F.when(
        F.col("o_kind") == "literal", F.concat(F.lit('"'), _escaped(F.col("o")), F.lit('"'), tail)
    ).otherwise(_named(F.col("o"), F.col("o_kind")))
    line = F.concat_ws(" ", _named(F.col("s"), F.col("s_kind")), _named(F.col("p"), F.lit("iri")), o, F.lit("."))
    return triples.select(line.alias("value"))


def write_ntriples(triples: DataFrame, path: str) -> None:
    to_lines(triples).write.text(path)


def _bare(c: Column) -> Column:
    inner = F.when(c.startswith("<"), F.substr(c, F.lit(2), F.length(c) - 2)).otherwise(c)
    return _local(inner)


def _local(c: Column) -> Column:
    return F.when(c.startswith(BASE), F.substr(c, F.lit(len(BASE) + 1))).otherwise(c)


def parse_lines(lines: DataFrame) -> tuple[DataFrame, DataFrame]:
    """``(TRIPLES, rejects(value))`` from ``lines(value)``; blank and comment lines are neither."""
    content = lines.where(~F.col("value").rlike(r"^\s*(#.*)?$"))
    good = content.where(F.col("value").rlike(_LINE))
    part = lambda k: F.regexp_extract("value", _LINE, k)
    kind = lambda c: F.when(c.startswith("_:"), "bnode").when(c.startswith("<"), "iri").otherwise("literal")
    raw = good.select(part(1).alias("s"), _local(part(2)).alias("p"), part(3).alias("o"))
    text = lambda k: F.regexp_extract("o", _TERM, k)
    empty = lambda c: F.when(c == "", F.lit(None)).otherwise(c)
    literal = kind(F.col("o")) == "literal"
    out = raw.select(
        _bare(F.col("s")).alias("s"),
        "p",
        F.when(literal, _unescaped(text(1))).otherwise(_bare(F.col("o"))).alias("o"),
        kind(F.col("s")).alias("s_kind"),
        kind(F.col("o")).alias("o_kind"),
        F.when(literal, _local(empty(text(2)))).alias("o_datatype"),
        F.when(literal, empty(text(3))).alias("o_lang"),
    )
    return out.select(*COLUMNS), content.where(~F.col("value").rlike(_LINE))


def read_ntriples(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    return parse_lines(spark.read.text(path))


_LINE_RE, _TERM_RE = re.compile(_LINE), re.compile(_TERM)


def parse_one(line: str) -> dict | None:
    """One line in Python, for the data source and the table function."""
    m = _LINE_RE.match(line)
    if not m:
        return None
    local = lambda x: x[len(BASE) :] if x.startswith(BASE) else x
    bare = lambda x: local(x[1:-1]) if x.startswith("<") else x
    kind = lambda x: "bnode" if x.startswith("_:") else "iri" if x.startswith("<") else "literal"
    s, p, o = m.groups()
    out = {"s": bare(s), "p": local(p), "o": bare(o), "s_kind": kind(s), "o_kind": kind(o), "o_datatype": None, "o_lang": None}
    if out["o_kind"] == "literal":
        t = _TERM_RE.match(o)
        out |= {"o": _unescape_one(t[1]), "o_datatype": local(t[2]) if t[2] else None, "o_lang": t[3]}
    return out


class NTriplesSource(DataSource):
    """``spark.read.format("ntriples").load(path)`` for files that executors can open by path.

    For object stores use ``read_ntriples``, which reads through Spark's own text reader.
    """

    @classmethod
    def name(cls) -> str:
        return "ntriples"

    def schema(self) -> str:
        return "s string, p string, o string, s_kind string, o_kind string, o_datatype string, o_lang string"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        import glob
        import os

        files = sorted(glob.glob(os.path.join(self.path, "*"))) if os.path.isdir(self.path) else [self.path]
        return [InputPartition(f) for f in files if not os.path.basename(f).startswith(("_", "."))]

    def read(self, partition):
        from propbounds.sources.ntriples import parse_one

        with open(partition.value, encoding="utf-8") as lines:
            for line in lines:
                found = parse_one(line.rstrip("\n"))
                if found is not None:
                    yield tuple(found[c] for c in COLUMNS)
