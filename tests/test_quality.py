from kbtools import kb_of, rows, values_kb

from propbounds import workloads
from propbounds.operators import quality, shapes, validate
from propbounds.operators.bounds import bound_diff, mine


def constraints(spark, *given):
    return spark.createDataFrame(
        [(t, [p], a, b, "constraint") for t, p, a, b in given], "type string, properties array<string>, lower long, upper long, status string"
    )


def base(spark):
    return kb_of(
        spark,
        [("a", "type", "B"), ("b", "type", "B"), ("c", "type", "B"), ("a", "title", "1"), ("b", "title", "1"), ("b", "title", "2")],
    )


def test_both_validators_agree(spark):
    kb = base(spark)
    g, counts, _ = workloads.constrained(kb, "B")
    wanted = constraints(spark, ("B", "title", 1, 1))
    found = rows(validate.validate_all(g, counts, wanted))
    assert found == [("B", "title", "b", 2, "max"), ("B", "title", "c", 0, "min")]
    assert rows(validate.validate_each(g, wanted)) == found


def test_open_upper_is_never_passed(spark):
    g, counts, _ = workloads.constrained(base(spark), "B")
    assert rows(validate.validate_all(g, counts, constraints(spark, ("B", "title", 0, None)))) == []


def test_open_and_strict_modes(spark):
    g, counts, _ = workloads.constrained(base(spark), "B")
    wanted = constraints(spark, ("B", "title", 1, 2), ("B", "note", 0, 1))
    by = lambda mode: {r["p"]: (r["complete"], r["consistent"], r["missing"]) for r in quality.checks(g, counts, wanted, mode).collect()}
    assert by("open") == {"title": (False, True, 1), "note": (True, True, 3)}
    assert by("strict") == {"title": (False, True, 1), "note": (True, True, 3)}
    tight = constraints(spark, ("B", "title", 0, 1))
    assert quality.checks(g, counts, tight, "open").first()["complete"] is True
    assert quality.checks(g, counts, tight, "strict").first()["complete"] is False


def test_ratios_and_shares(spark):
    g, counts, found = workloads.constrained(values_kb(spark, {"p": [1, 1, 1, 0], "q": [1, 1, 1, 1]}), "T")
    checked = quality.checks(g, counts, found)
    assert rows(quality.ratios(checked)) == [("T", 2, 1, 2)]
    assert {r["p"]: r["missing"] for r in quality.shares(checked).collect()} == {"p": 0.25, "q": 0.0}


def test_promotion(spark):
    patterns = mine(values_kb(spark, {"p": [1, 2], "q": [1, 1]}), "T")
    decisions = spark.createDataFrame(
        [("T", "p", True, 0, None), ("T", "q", False, None, None)], "type string, p string, accept boolean, lower long, upper long"
    )
    got = {r["properties"][0]: (r["status"], r["lower"], r["upper"]) for r in quality.promote(patterns, decisions).collect()}
    assert got == {"p": ("constraint", 0, 2), "q": ("rejected", 1, 1)}


def test_exports(spark):
    found = mine(values_kb(spark, {"p": [1, 2]}), "T", open_upper=("if_support_below", 5))
    shape = shapes.to_shapes(found).first()["shape"]
    assert "sh:minCount 1" in shape and "maxCount" not in shape
    assert [r["kind"] for r in shapes.to_restrictions(found).collect()] == ["minCardinality"]


def test_schema_graph(spark):
    kb = kb_of(spark, [("a", "type", "T"), ("b", "type", "U"), ("a", "to", "b"), ("a", "note", "b", "literal")])
    assert rows(shapes.schema_graph(kb, mine(kb))) == [("T", "to", "U", 1, 1)]


def test_bound_diff_sees_missing_sides(spark):
    a, b = mine(values_kb(spark, {"p": [1, 2], "q": [1, 1]}), "T"), mine(values_kb(spark, {"p": [1, 3]}), "T")
    assert {tuple(r["properties"]): (r["upper_a"], r["upper_b"]) for r in bound_diff(a, b).collect()} == {("p",): (2, 3), ("q",): (1, None)}
