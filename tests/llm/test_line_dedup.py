import hashlib

import duckdb
from helpers import docs_of, odd_docs
from pyspark.sql import functions as F

from propbounds.llm import line_dedup as L
from propbounds.plans.checks import plan_text


def brute(docs):
    """(doc_id, text) pairs → doc_id: (lines, dropped, digest)."""
    lower = str.maketrans(L.ascii_lower.__globals__["UPPER"], L.ascii_lower.__globals__["LOWER"])
    key = lambda line: line.strip(" \t\n\x0b\x0c\r").translate(lower)
    holders = {}
    for i, text in docs:
        for line in (text or "").split("\n"):
            holders.setdefault(key(line), set()).add(i)
    out = {}
    for i, text in docs:
        lines = (text or "").split("\n")
        keep = [x for x in lines if len(key(x)) < 10 or len(holders[key(x)]) < 2 or min(holders[key(x)]) == i]
        out[i] = (len(lines), len(lines) - len(keep), hashlib.sha256("\n".join(keep).encode()).hexdigest())
    return out


TEXTS = [
    "Shared line one\nown a\nSHARED LINE ONE  \nend", "\tshared line one\nshort\nshort", None, "", "short\n\n\nGRÜßE an alle Leute",
    "grüße an alle leute\nGRÜßE an alle leute", "x\n" * 300 + "shared line one", "\n", "only here, and long\nonly here, and long",
]


def test_matches_brute_force(spark, tmp_path):
    docs_of(spark, TEXTS).coalesce(1).write.parquet(str(tmp_path / "documents.parquet"))
    got = {r[0]: tuple(r[1:]) for r in L.op7_line_dedup(spark, str(tmp_path)).collect()}
    assert got == brute(list(enumerate(TEXTS)))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    assert got == {r[0]: tuple(r[1:]) for r in con.execute(L.OP7_SQL).fetchall()}


def test_no_python_in_the_plan(spark):
    text = plan_text(L.dedup_lines(docs_of(spark, TEXTS)))
    assert "Python" not in text and "Pandas" not in text and "Arrow" not in text


def test_odd_rows_and_clashing_columns(spark):
    docs = odd_docs(spark)
    out = L.dedup_lines(docs)
    assert out.count() == docs.count() and dict(out.dtypes)["n_lines"] == "bigint"
    assert out.where("size <> 'mine'").count() == 0
    assert L.dedup_lines(docs.limit(0)).count() == 0
    assert out.where(F.col("doc_id") == 0).first()["text"] == ""
