"""Counts by sketch: held as rows, equal to the built-in sketch where it counts empty registers."""

import pytest
from kbtools import kb_of, rows
from pyspark.sql import functions as F

from propbounds.operators.cardinality import approx_counts
from propbounds.operators.kb import KnowledgeBase
from propbounds.plans.checks import plan_text


def sized(spark, sizes):
    """A base whose entity ``e<n>`` has ``n`` values."""
    ns = spark.createDataFrame([(n,) for n in sizes], "n long")
    values = ns.select(F.concat(F.lit("e"), "n").alias("s"), F.explode(F.sequence(F.lit(1), F.col("n"))).alias("i"), "n")
    facts = values.select("s", F.lit("p").alias("p"), F.concat_ws(":", "n", "i").alias("o"))
    types = ns.select(F.concat(F.lit("e"), "n"), F.lit("type"), F.lit("T"))
    none = F.lit(None).cast("string")
    return KnowledgeBase(facts.unionAll(types).select("*", F.lit("iri").alias("s_kind"), F.lit("iri").alias("o_kind"), none.alias("o_datatype"), none.alias("o_lang")))


@pytest.mark.parametrize("rsd", [0.01, 0.05])
def test_sketch_is_that_of_spark_and_within_its_error(spark, rsd):
    sizes = [1, 2, 50, 300, 9000, 30_000, 120_000]
    kb = sized(spark, sizes)
    built_in = dict(rows(kb.facts().groupBy("s").agg(F.approx_count_distinct("o", rsd))))
    found = {r["entity"]: r["v"] for r in approx_counts(kb, "T", rsd).collect()}
    assert found.keys() == built_in.keys()
    for n in sizes:
        assert abs(found[f"e{n}"] - n) <= 4 * rsd * n
        if n <= (9000 if rsd == 0.01 else 300):
            assert found[f"e{n}"] == built_in[f"e{n}"]


def test_sketch_keeps_no_array_of_registers_for_each_entity(spark):
    kb = kb_of(spark, [("a", "type", "T"), ("a", "p", "x"), ("a", "p", "x"), ("a", "q", "x"), ("b", "p", "x")])
    found = approx_counts(kb, "T")
    assert rows(found) == [("T", "p", "a", 1), ("T", "q", "a", 1)]
    assert "approx_count_distinct" not in plan_text(found)


def test_sketch_serves_small_errors_and_refuses_those_without_registers(spark):
    assert rows(approx_counts(sized(spark, [1000]), "T", 0.0001).select("v")) == [(1000,)]
    with pytest.raises(ValueError, match="index bits"):
        approx_counts(sized(spark, [1]), "T", 0.6)
