"""The nested statement on a clique with more paths than the session's guard on recursion allows."""

from kbtools import kb_of, rows

from propbounds.operators import bounds as B
from propbounds.operators.cardinality import count_values
from propbounds.operators.nested import mine_nested_bounds, nested_query

PARTS = [f"part/{i}" for i in range(1100)]
EQUAL = [(x, "equals", "part/0") for x in PARTS[1:]]


def test_bounds_of_a_large_clique(spark):
    kb = kb_of(spark, EQUAL + [(x, "type", "Part") for x in PARTS] + [(x, "size", str(i % 4), "literal") for i, x in enumerate(PARTS)])
    take = ("type", "properties", "lower", "upper", "support")
    assert rows(mine_nested_bounds(kb, "Part").select(*take)) == rows(B.mine(kb, "Part").select(*take)) == [("Part", ["size"], 4, 4, 1)]


def test_values_in_a_large_clique(spark):
    kb = kb_of(spark, EQUAL + [("order/1", "type", "Order"), ("order/2", "type", "Order")]
               + [("order/1", "hasPart", x) for x in PARTS] + [("order/2", "hasPart", x) for x in ("part/7", "part/9", "part/x")])
    assert rows(nested_query(kb, "hasPart", "Order")) == [("order/1", 1), ("order/2", 2)]


def test_subjects_in_a_large_clique(spark):
    kb = kb_of(spark, EQUAL + [(x, "type", "Part") for x in PARTS] + [(x, "suppliedBy", f"supplier/{i % 5}") for i, x in enumerate(PARTS)])
    counted = count_values(B.prepared(kb)[0], "Part").select("entity", "v")
    assert rows(nested_query(kb, "suppliedBy", "Part")) == rows(counted) == [("part/0", 5)]


def counted_rows(spark, kb):
    """The base with an accumulator of the rows that are taken from its triples."""
    taken = spark.sparkContext.accumulator(0)

    def passed(batches):
        for batch in batches:
            taken.add(len(batch))
            yield batch

    return kb.with_triples(kb.triples.mapInPandas(passed, kb.triples.schema)), taken


def test_subjects_are_read_once(spark):
    triples = [("part/1", "equals", "part/0")] + [(x, "type", "Part") for x in PARTS[:2]] + [(x, "suppliedBy", "supplier/1") for x in PARTS[:2]]
    kb, taken = counted_rows(spark, kb_of(spark, triples))
    assert rows(nested_query(kb, "suppliedBy", "Part")) == [("part/0", 1)]
    assert taken.value == len(triples)


def test_values_are_read_once(spark):
    triples = [("part/1", "equals", "part/0"), ("order/1", "type", "Order")] + [("order/1", "hasPart", x) for x in PARTS[:2]]
    kb, taken = counted_rows(spark, kb_of(spark, triples))
    assert rows(nested_query(kb, "hasPart", "Order")) == [("order/1", 1)]
    assert taken.value == len(triples)
